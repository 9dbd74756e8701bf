"""BPE encoding and decoding through a table of distinct words.

Spark splits texts at ASCII white space, which the tokenizer drops and never merges across. Blocks of documents are
dictionary-coded: each keeps, per position, the number of the word. Their distinct words are dealt out by a hash of the
word, so that each distinct word is encoded once, however often and wherever it occurs; a block takes its words' ids
back and joins them to its positions. A task holds a block's or a part's distinct words, never a whole table of them. Decoding joins ids to
their pieces by id; the pieces, as many as the tokenizer has, lie in an array by id in each worker, so that the join is a look-up by place
and the ids, which are most of the data, are not exploded to rows and grouped back.

Fits tokenizers without a decoder (pieces joined by one space) whose pre-tokenizer drops white space. Defined results:
null and empty texts have no ids and decode to an empty text; repeated rows and keys give a row each; a null key stays.
"""

from __future__ import annotations

import math
import zlib
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WORD_GAP, WordEncoder, extended, word_tokenizer

BLOCK_WORDS = 2_000_000
#: Parts the words are dealt to at least; a task holds the distinct words of one part at a time. Distinct words grow like the square
#: root of a text or a little faster, and so do the parts: ``PARTS`` for each square root of a gigabyte of input.
PARTS = 64
DECODED_IDS = 500_000


def pack_codes(codes: np.ndarray) -> bytes:
    """Word numbers as byte planes, compressed."""
    return zlib.compress(np.ascontiguousarray(codes.astype("<u4").view(np.uint8).reshape(-1, 4).T).tobytes(), 1)


def unpack_codes(raw: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(zlib.decompress(raw), np.uint8).reshape(4, -1).T).view("<u4").ravel()


def _blocks(key: str, block_words: int, parts: int):
    """A row per block: its number and, in one column, all it holds: keys, words per document, word numbers, and the
    distinct words dealt to ``parts`` by hash (each part sorted and compressed)."""

    def run(batches):
        from pyspark import TaskContext

        first, k = TaskContext.get().partitionId() << 32, 0
        for b in batches:
            lists = b.column(1)
            ends = np.cumsum(pc.list_value_length(lists).to_numpy(zero_copy_only=False).astype(np.int64))
            lo = 0
            while lo < len(ends):
                base = ends[lo - 1] if lo else 0
                hi = max(lo + 1, int(np.searchsorted(ends, base + block_words, side="right")))
                docs = lists.slice(lo, hi - lo)
                coded = docs.flatten().dictionary_encode()
                words = coded.dictionary.to_pylist()
                part = np.fromiter((zlib.crc32(w.encode()) % parts for w in words), np.int64, len(words))
                order = pc.sort_indices(coded.dictionary).to_numpy().astype(np.int64)
                order = order[np.argsort(part[order], kind="stable")]
                cut = np.searchsorted(part[order], np.arange(parts + 1))
                blobs = [(p, zlib.compress("\n".join(words[i] for i in order[cut[p] : cut[p + 1]]).encode(), 1)) for p in range(parts) if cut[p] < cut[p + 1]]
                row = {"keys": b.column(0).slice(lo, hi - lo), "lens": pc.list_value_length(docs).cast(pa.int32())}
                held = pa.StructArray.from_arrays(
                    [
                        *(pa.ListArray.from_arrays(pa.array([0, len(v)], pa.int32()), v) for v in row.values()),
                        pa.array([pack_codes(coded.indices.to_numpy())], pa.binary()),
                        pa.array([pack_codes(order)], pa.binary()),
                        pa.array([[{"part": p, "words": w} for p, w in blobs]], pa.list_(pa.struct({"part": pa.int32(), "words": pa.binary()}))),
                    ],
                    names=["keys", "lens", "codes", "order", "blobs"],
                )
                yield pa.record_batch([pa.array([first + k], pa.int64()), held], names=["block", "held"])
                lo, k = hi, k + 1

    return run


def _parts_out(batches):
    for b in batches:
        blobs = b.column(1).field("blobs")
        flat = blobs.flatten()
        block = b.column(0).take(pa.array(np.repeat(np.arange(len(b)), pc.list_value_length(blobs).to_numpy(zero_copy_only=False))))
        yield pa.record_batch([block, flat.field("part"), flat.field("words")], names=["block", "part", "words"])


def _encode_words(path: str):
    """Rows come part by part, so that a word's rows are together: each distinct word is encoded when it comes first."""

    def run(batches):
        encode, part, known = WordEncoder(path), None, {}
        for b in batches:
            out = []
            for p, blob in zip(b.column(1).to_pylist(), b.column(2).to_pylist()):
                if p != part:
                    part, known = p, {}
                words = zlib.decompress(blob).decode().split("\n")
                new = [w for w in words if w not in known]
                known.update(zip(new, encode(new)))
                ids = [known[w] for w in words]
                n = np.fromiter(map(len, ids), np.uint32, len(ids))
                out.append(zlib.compress(n.tobytes() + pack_codes(np.fromiter(chain.from_iterable(ids), np.uint32, int(n.sum()))), 1))
            yield pa.record_batch([b.column(0), b.column(1), pa.array(out, pa.binary())], names=["block", "part", "ids"])

    return run


def parts_for(docs: DataFrame) -> int:
    """Parts by the size of the files below ``docs`` (what the scan's statistics say, no job); results do not depend on it."""
    size = int(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    if size >= 1 << 60:  # not known
        return PARTS
    return min(16_384, max(PARTS, math.ceil(PARTS * math.sqrt(size / 2**30))))


def encode(docs: DataFrame, tokenizer: str, key: str = "doc_id", text: str = "text", block_words: int = BLOCK_WORDS, parts: int | None = None) -> DataFrame:
    """key, ids (array of int): each text's token ids, as the ``tokenizers`` file ``tokenizer`` gives them."""
    parts = parts or parts_for(docs)
    kind = docs.schema[key].dataType.simpleString()
    split = docs.select(F.col(key), F.split(F.coalesce(F.col(text), F.lit("")), WORD_GAP).alias("w"))
    held = f"struct<keys:array<{kind}>,lens:array<int>,codes:binary,`order`:binary,blobs:array<struct<part:int,words:binary>>>"
    # both uses below read this one exchange
    blocks = split.mapInArrow(_blocks(key, block_words, parts), f"block long, held {held}").repartition(F.col("block"))
    dealt = blocks.mapInArrow(_parts_out, "block long, part int, words binary").repartition(F.col("part")).sortWithinPartitions("part")
    coded = dealt.mapInArrow(_encode_words(tokenizer), "block long, part int, ids binary")

    def join_back(left: pa.Table, right: pa.Table) -> pa.Table:
        by_part = right.take(pc.sort_indices(right.column("part")))
        n, flat = [], []
        blobs = left.column("held").combine_chunks()
        order = unpack_codes(blobs.field("order")[0].as_py())
        for raw, words in zip(by_part.column("ids").to_pylist(), _counts(blobs)):
            raw = zlib.decompress(raw)
            n.append(np.frombuffer(raw[: 4 * words], np.uint32))
            flat.append(unpack_codes(raw[4 * words :]))
        n, flat = np.concatenate(n).astype(np.int32), np.concatenate(flat)
        start = np.concatenate(([0], np.cumsum(n)))[:-1]
        at_word, n_word = np.zeros(len(n), np.int32), np.zeros(len(n), np.int32)
        at_word[order], n_word[order] = start, n
        codes = unpack_codes(blobs.field("codes")[0].as_py())
        lens = blobs.field("lens").flatten().to_numpy().astype(np.int64)
        m = n_word[codes]
        ends = np.concatenate((np.zeros(1, np.int32), np.cumsum(m, dtype=np.int32)))
        at = np.repeat(at_word[codes] - ends[:-1], m)
        at += np.arange(len(at), dtype=np.int32)
        lists = pa.ListArray.from_arrays(pa.array(ends[np.concatenate(([0], np.cumsum(lens)))], pa.int32()), pa.array(flat[at].astype(np.int32)))
        return pa.table({key: blobs.field("keys").flatten(), "ids": lists})

    schema = extended(docs.select(key).schema, "ids array<int>")
    return blocks.groupBy("block").cogroup(coded.groupBy("block")).applyInArrow(join_back, schema)


def _counts(blobs) -> list[int]:
    """Words in each part of a block."""
    return [zlib.decompress(x["words"]).count(b"\n") + 1 for x in blobs.field("blobs")[0].as_py()]


def decode(encoded: DataFrame, tokenizer: str, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """``encoded`` with the decoded text in ``out``; null ids decode to an empty text."""

    def run(batches):
        t = word_tokenizer(tokenizer)
        pieces = pa.array([t.id_to_token(i) or "" for i in range(t.get_vocab_size(with_added_tokens=True))], pa.large_string())
        for b in batches:
            whole = pc.fill_null(b.column(b.schema.get_field_index(ids)), pa.scalar([], pa.list_(pa.int32())))
            cut, lo = np.concatenate(([0], np.cumsum(pc.list_value_length(whole).to_numpy(zero_copy_only=False).astype(np.int64)))), 0
            while lo < len(b):  # so many ids at a time, or one text's
                hi = max(lo + 1, int(np.searchsorted(cut, cut[lo] + DECODED_IDS, side="right")) - 1)
                lists = pa.LargeListArray.from_arrays(pa.array(cut[lo : hi + 1] - cut[lo], pa.int64()), pieces.take(whole.slice(lo, hi - lo).flatten()))
                yield pa.record_batch([*b.slice(lo, hi - lo).columns, pc.binary_join(lists, pa.scalar(" ", pa.large_string())).cast(pa.string())], names=[*b.schema.names, out])
                lo = hi

    return encoded.drop(out).mapInArrow(run, extended(encoded.drop(out).schema, f"{out} string"))
