"""Packing documents into sequences of a fixed capacity by hierarchical best fit.

Documents are encoded and cut into pieces of at most ``capacity`` tokens. Pieces are dealt out to groups of bounded
size; each packs its own by best fit (longest first, into the fullest sequence that has room) and emits sequences that
are full but for a small slack. The underfull ones become items of the next level, whose fewer groups merge them by
best fit again, until one group is left or a level no longer makes a seventh of its items go (as when none fits beside
another): a further one would only deal the same items out again. Groups are dealt by the row's place in a written table, so no key is hot.

Defined results: a null or empty text is its end token alone; repeated rows are packed one by one; a null key is kept;
an empty table gives no row. Only documents longer than the capacity are cut.
"""

from __future__ import annotations

import itertools
import math
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WordLists, extended, staged

CAPACITY = 4096
GROUP_ITEMS = 8192
SLACKS = (0.01, 0.03, 0.1)
#: Text that a task splits and encodes at a time, unless one document is longer.
SLICE_BYTES = 1 << 20


def _offsets(lens: np.ndarray) -> np.ndarray:
    return np.concatenate(([0], np.cumsum(lens)))


def encoded_rows(tokenizer: str, end_id: int):
    """For batches of (key, text): (keys, flat ids with each document's end token, offsets by document). A batch is split into words and
    encoded a slice of documents at a time, so that a task's memory does not follow the batch's."""

    def run(batches):
        encode = WordLists(tokenizer)
        for b in batches:
            cut, lo = _offsets(pc.binary_length(b.column(1)).to_numpy().astype(np.int64)), 0
            while lo < len(b):
                hi = max(lo + 1, int(np.searchsorted(cut, cut[lo] + SLICE_BYTES, side="right")) - 1)
                words = pc.ascii_split_whitespace(b.column(1).slice(lo, hi - lo))
                per_doc = _offsets(pc.list_value_length(words).to_numpy().astype(np.int64))
                coded = words.flatten().dictionary_encode()
                lists = encode(coded.dictionary.to_pylist()).take(coded.indices)
                at = lists.offsets.to_numpy().astype(np.int64)[per_doc]
                yield b.column(0).slice(lo, hi - lo), np.insert(lists.flatten().to_numpy(), at[1:], np.uint32(end_id)), at + np.arange(len(at))
                lo = hi

    return run


def token_pieces(docs: DataFrame, tokenizer: str, key: str = "doc_id", text: str = "text", capacity: int = CAPACITY, end_id: int = 1, with_ids: bool = False) -> DataFrame:
    """key, piece, start, length, ids_crc32 (and the ids themselves, if asked for): one row per piece."""
    encode = encoded_rows(tokenizer, end_id)

    def run(batches):
        for keys, flat, off in encode(batches):
            total = np.diff(off)
            n = -(-total // capacity)
            doc = np.repeat(np.arange(len(total)), n)
            piece = np.arange(n.sum()) - np.repeat(_offsets(n)[:-1], n)
            start = piece * capacity
            length = np.minimum(capacity, total[doc] - start)
            raw, begin = memoryview(flat.astype("<u4").tobytes()), off[:-1][doc] + start
            crc = [zlib.crc32(raw[4 * a : 4 * (a + m)]) for a, m in zip(begin.tolist(), length.tolist())]
            arrays = [keys.take(pa.array(doc)), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
            names = [key, "piece", "start", "length", "ids_crc32"]
            if with_ids:
                arrays.append(pa.ListArray.from_arrays(pa.array(_offsets(length), pa.int32()), pa.array(flat.astype(np.int32))))
                names.append("ids")
            yield pa.record_batch(arrays, names=names)

    rows = docs.select(F.col(key), F.make_valid_utf8(F.coalesce(F.col(text), F.lit(""))).alias("t"))
    return rows.mapInArrow(run, extended(docs.select(key).schema, "piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * with_ids))


def best_fit(sizes: np.ndarray, capacity: int) -> np.ndarray:
    """The sequence of each item, by best fit of the longest first. Sequences by room are found in a bit mask."""
    rooms: dict[int, list[int]] = {}
    mask, n, out = 0, 0, np.zeros(len(sizes), np.int64)
    for i in np.argsort(-sizes, kind="stable").tolist():
        s = int(sizes[i])
        fits = mask >> s
        if fits:
            room = s + (fits & -fits).bit_length() - 1
            bin_ = rooms[room].pop()
            if not rooms[room]:
                mask ^= 1 << room
        else:
            room, bin_, n = capacity, n, n + 1
        left = room - s
        if left:
            stack = rooms.setdefault(left, [])
            if not stack:
                mask |= 1 << left
            stack.append(bin_)
        out[i] = bin_
    return out


def _merge(level: int, capacity: int, slack: int):
    def run(group: pa.Table) -> pa.Table:
        sizes = group.column("size").to_numpy()
        bins = best_fit(sizes, capacity)
        order = np.argsort(bins, kind="stable")
        members = group.column("members").combine_chunks().take(pa.array(order))
        per_item = pc.list_value_length(members).to_numpy(zero_copy_only=False).astype(np.int64)
        n = int(bins.max()) + 1
        size = np.bincount(bins, weights=sizes, minlength=n).astype(np.int64)
        count = np.bincount(bins[order], weights=per_item, minlength=n).astype(np.int64)
        ids = (level << 56) + (group.column("grp")[0].as_py() << 20) + np.arange(n)
        packed = pa.ListArray.from_arrays(pa.array(_offsets(count), pa.int32()), members.flatten())
        return pa.table({"bin": pa.array(ids, pa.int64()), "size": pa.array(size, pa.int64()), "open": pa.array(size < capacity - slack), "members": packed})

    return run


def pack(pieces: DataFrame, capacity: int = CAPACITY, group_items: int = GROUP_ITEMS, size: str = "length") -> DataFrame:
    """``pieces`` with ``sequence_id`` and ``offset``. ``size``: the column with sizes, from 1 to ``capacity``."""
    columns = [c for c in pieces.columns if c not in ("sequence_id", "offset")]
    items = staged(pieces.select(F.col(size).cast("long").alias("size"), F.array(F.struct(*columns)).alias("members")), "pack-items")
    done, before = [], math.inf
    member = items.schema["members"].dataType.simpleString()
    for level in itertools.count():
        n = items.count()
        groups = max(1, -(-n // group_items))
        last = groups == 1 or n > 0.85 * before
        before = n
        slack = capacity if last else int(capacity * SLACKS[min(level, len(SLACKS) - 1)])
        dealt = items.withColumn("grp", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(groups)))
        merged = dealt.groupBy("grp").applyInArrow(_merge(level, capacity, slack), f"bin long, size long, open boolean, members {member}")
        merged = staged(merged, f"pack-level{level}")
        done.append(merged if last else merged.where("not open"))
        if last:
            break
        items = merged.where("open").select("size", "members")
    out = done[0]
    for more in done[1:]:
        out = out.unionByName(more)
    def lay(batches):
        for b in batches:
            lists = b.column(1)
            n = pc.list_value_length(lists).to_numpy(zero_copy_only=False).astype(np.int64)
            flat = lists.flatten()
            lengths = flat.field(flat.type.get_field_index(size)).to_numpy(zero_copy_only=False).astype(np.int64)
            before = _offsets(lengths)[:-1]
            first = np.repeat(_offsets(lengths)[_offsets(n)[:-1]], n)
            which = pa.array(np.repeat(np.arange(len(b)), n))
            yield pa.record_batch([*flat.flatten(), b.column(0).take(which), pa.array(before - first, pa.int64())], names=[*columns, "sequence_id", "offset"])

    return out.select("bin", "members").mapInArrow(lay, extended(pieces.select(*columns).schema, "sequence_id long, offset long"))
