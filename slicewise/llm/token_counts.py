"""Token counts of the fields or sections of documents, from one encoding of each whole document.

The document is encoded once; token i covers the bytes [offset i, offset i + length i), which follow from the
vocabulary. Sections are byte spans that follow one another. Tokens join spans as intervals (both are in order, so a binary search does);
a token that crosses a border is given whole to one section by ``rule``: ``start`` (that of its first byte, default),
``end`` (that of its last byte) or ``majority`` (that with most of its bytes, the earlier one at a tie). So the counts of
a document's sections add up to the tokens of the document.

Here sections are the text's lines, each with the line feed that ends it. A null text has no section and no row; an
empty one has one empty section. Whole texts are read; repeated rows are counted row by row. White-space runs of
``LONG_GAP`` characters or more, which the tokenizer's pattern cannot match (it stops with a stack overflow near a
million), are cut out where the pattern cuts them anyway and encoded as the one piece they are.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cached_by_path, extended

RULES = ("start", "end", "majority")
LONG_GAP = 10_000
# fixed values: the characters of Unicode's White_Space property
_GAP = re.compile("[\t-\r\\x20\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]{%d,}" % LONG_GAP)


def encode_whole(enc, text: str) -> list[int]:
    """Ids of the whole text. The pattern must give a run of white space as one piece, but for its last character before other text."""
    out, at = [], 0
    for m in _GAP.finditer(text):
        end = m.end() - (m.end() < len(text))
        out += enc.encode_ordinary(text[at : m.start()])
        out += enc._encode_single_piece(text[m.start() : end])
        at = end
    return out + enc.encode_ordinary(text[at:])


def attribute(lengths: np.ndarray, bounds: np.ndarray, rule: str = "start") -> np.ndarray:
    """Tokens of each span. lengths: bytes of each token in order; bounds: ends of the spans, ascending, the last the total."""
    if rule not in RULES:
        raise ValueError(f"rule must be one of {RULES}")
    ends = np.cumsum(lengths)
    starts = ends - lengths
    own = np.searchsorted(bounds, starts, side="right")
    if rule != "start":
        last = np.searchsorted(bounds, ends - 1, side="right")
        if rule == "end":
            own = last
        else:
            cross = np.flatnonzero(last > own)
            for i in cross:
                edges = np.clip(np.concatenate(([starts[i]], bounds[own[i] : last[i]], [ends[i]])), starts[i], ends[i])
                own[i] += int(np.argmax(np.diff(edges)))
    return np.bincount(np.minimum(own, len(bounds) - 1), minlength=len(bounds)) if len(bounds) else np.zeros(0, np.int64)


def _encoding(path: str, pattern: str):
    import tiktoken

    def load(p):
        import base64

        with open(p, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        size = np.zeros(max(ranks.values()) + 1, np.int64)
        for k, v in ranks.items():
            size[v] = len(k)
        return tiktoken.Encoding("given", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}), size

    return cached_by_path(tiktoken, path, load)


def section_counts(docs: DataFrame, vocabulary: str, pattern: str, key: str = "doc_id", text: str = "text", rule: str = "start") -> DataFrame:
    """One row per section: key, section (from 0), start_byte, n_bytes, n_tokens."""
    if rule not in RULES:
        raise ValueError(f"rule must be one of {RULES}")

    def run(batches):
        enc, size = _encoding(vocabulary, pattern)
        for b in batches:
            at, sec, start, length, n = [], [], [], [], []
            for i, t in enumerate(b.column(1).to_pylist()):
                if t is None:
                    continue
                raw = np.frombuffer(t.encode(), np.uint8)
                ends = np.flatnonzero(raw == 10) + 1
                if not len(ends) or ends[-1] < len(raw):
                    ends = np.append(ends, len(raw))
                ids = np.array(encode_whole(enc, t), np.int64)
                own = attribute(size[ids], ends, rule)
                at.append(np.full(len(ends), i))
                sec.append(np.arange(len(ends)))
                start.append(np.concatenate(([0], ends[:-1])))
                length.append(np.diff(ends, prepend=0))
                n.append(own)
            if at:
                cat = lambda v, kind: pa.array(np.concatenate(v), kind)
                yield pa.record_batch([b.column(0).take(cat(at, pa.int64())), cat(sec, pa.int32()), cat(start, pa.int64()), cat(length, pa.int64()), cat(n, pa.int64())], names=[key, "section", "start_byte", "n_bytes", "n_tokens"])

    rows = docs.select(F.col(key), F.col(text))
    return rows.mapInArrow(run, extended(rows.select(key).schema, "section int, start_byte long, n_bytes long, n_tokens long"))
