"""Helpers shared by the operators: tables, folds, shared scratch space."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

#: Characters that separate words: space and U+0009 to U+000D.
WORD_GAP = r"[\x20\x09-\x0D]+"
HELD_OUT_FOLD = 2
_own_dirs: dict[str, str] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share (``spark.checkpoint.dir``); on one machine a temporary one of our own where the session names none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _own_dirs:
        _own_dirs[app] = tempfile.mkdtemp(prefix="slicewise-")
        atexit.register(shutil.rmtree, _own_dirs[app], True)
    return "file://" + _own_dirs[app]


def staged(df: DataFrame, name: str, codec: str = "zstd") -> DataFrame:
    """Writes ``df`` to the shared folder and returns the written table: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", codec).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def extended(schema: StructType, ddl: str) -> StructType:
    """``schema`` with the fields of ``ddl`` after its own."""
    return StructType(schema.fields + StructType.fromDDL(ddl).fields)


def others(df: DataFrame, *names: str) -> list[Column]:
    """The columns of ``df`` but those named so, in any case."""
    gone = {n.lower() for n in names}
    return [df[f"`{c}`"] for c in df.columns if c.lower() not in gone]


def free_name(df: DataFrame, base: str = "_text") -> str:
    """``base``, longer where ``df`` has a column of that name."""
    taken = {c.lower() for c in df.columns}
    while base.lower() in taken:
        base += "_"
    return base


def let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` evaluated once, also where ``body`` uses it within lambda functions."""
    return F.element_at(F.transform(F.array(value), body), 1)


def computed(df: DataFrame, **columns: Column) -> DataFrame:
    """``df`` with ``columns``, each evaluated once a row: neither filters nor later projections move through the generator."""
    kept = [c for c in df.columns if c not in columns]
    return df.select(*kept, F.inline(F.array(F.struct(*(v.alias(k) for k, v in columns.items())))))


def fold(key: Column) -> Column:
    """crc32 of the key as text, mod 4; a null key counts as an empty text."""
    return F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")) % 4


def draw(key: Column) -> Column:
    """A fixed pseudo-random number in [0, 1) of a row's key, for bounded samples."""
    return F.pmod(F.xxhash64(F.lit(20177), key.cast("string")), F.lit(1 << 30)) / float(1 << 30)


def words(text: Column) -> Column:
    """Words of a text in order; null gives none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), WORD_GAP), lambda w: w != "")


def cached_by_path(module, path: str, load):
    """``load(path)``, kept for the life of the Python worker on ``module``."""
    kept = module.__dict__.setdefault("_loaded_by_path", {})
    if path not in kept:
        kept[path] = load(path)
    return kept[path]


def word_tokenizer(path: str):
    """A ``tokenizers`` file without truncation or padding, running on the task's own core."""
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    import tokenizers

    def load(p):
        t = tokenizers.Tokenizer.from_file(p)
        t.no_truncation()
        t.no_padding()
        return t

    return cached_by_path(tokenizers, path, load)


class WordEncoder:
    """Token ids of words (texts without ASCII white space), as the tokenizer gives them.

    Latin letters, perhaps with marks at their end, go straight to the BPE model, once for each letter sequence and each
    run of marks; a probe at the start confirms that the tokenizer's steps before it come to the same. Any other word
    goes through the whole tokenizer.
    """

    KEPT = 400_000
    MARKS = ".,!?;:"
    PROBE = ("Straße,", "ÀÉÎ.", "naïve", "the", "Zürich!?", "x;", "ÿþ:")

    def __init__(self, path: str):
        import re

        self.tokenizer = word_tokenizer(path)
        self.model = self.tokenizer.model
        self.letters = re.compile("[a-zß-öø-ÿ]+").fullmatch
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # bytes that byte-level BPE writes as themselves
        hidden = [b for b in range(256) if b not in set(shown)]
        self.written = {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(hidden)}
        self.known: dict[str, list[int]] = {}
        self.marks: dict[str, list[int]] = {}
        self.direct = True
        self.direct = self(list(self.PROBE)) == [self._whole(w) for w in self.PROBE]

    def _whole(self, word: str) -> list[int]:
        return self.tokenizer.encode(word, add_special_tokens=False).ids

    def _of_letters(self, run: str) -> list[int] | None:
        """Ids of a lower-case run of letters; None if it holds anything else."""
        if not self.letters(run):
            return None
        as_bytes = run if run.isascii() else "".join(map(self.written.__getitem__, run.encode()))
        return [t.id for t in self.model.tokenize(as_bytes)]

    def _new(self, run: str) -> list[int] | None:
        ids = self._of_letters(run)
        if ids is not None:
            if len(self.known) > self.KEPT:
                self.known.clear()
            self.known[run] = ids
        return ids

    def __call__(self, words: list[str]) -> list[list[int]]:
        if not self.direct:
            return [e.ids for e in self.tokenizer.encode_batch(words, add_special_tokens=False)]
        known, marks, out = self.known, self.marks, []
        for word, low in zip(words, "\n".join(words).lower().split("\n")):
            run = low.rstrip(self.MARKS)
            ids = known.get(run)
            if ids is None:
                ids = self._new(run)
            if ids is None:
                ids = self._whole(word)
            elif len(run) < len(low):
                end = low[len(run) :]
                if end not in marks:
                    if len(marks) > self.KEPT:
                        marks.clear()
                    marks[end] = self._whole(end)
                ids = ids + marks[end]
            out.append(ids)
        return out


class WordLists:
    """Token ids of words, as ``WordEncoder`` gives them, in one Arrow list array for each call.

    What was met before is held as a number for each letter sequence, run of marks or other word, and all ids in one array:
    230 bytes for a word of nine letters, 500 with lists of ids (traced). Beyond ``kept`` of them, or ten times as many ids (long words), it starts anew
    with the next call.
    """

    def __init__(self, path: str, kept: int = WordEncoder.KEPT):
        self.encoder, self.kept = WordEncoder(path), kept
        self._forget()

    def _forget(self) -> None:
        self.runs: dict[str, int] = {}
        self.others: dict[str, int] = {}
        self.marks: dict[str, int] = {"": 0}
        self.ids, self.ends = np.zeros(0, np.uint32), np.zeros(2, np.int32)  # the first list is empty: no marks

    def __call__(self, words: list[str]) -> pa.ListArray:
        if len(self.runs) + len(self.others) + len(self.marks) > self.kept or len(self.ids) > 10 * self.kept:
            self._forget()
        runs, others, marks, encoder = self.runs, self.others, self.marks, self.encoder
        n, fresh, parts = len(self.ends) - 1, [], []  # parts: two numbers a word, the second that of its marks
        for word, low in zip(words, "\n".join(words).lower().split("\n")):
            run, end = low.rstrip(encoder.MARKS), 0
            at = runs.get(run)
            if at is None:
                at = others.get(word)
                if at is None:
                    ids = encoder._of_letters(run) if encoder.direct else None
                    if ids is None:
                        at = others[word] = n + len(fresh)
                        fresh.append(encoder._whole(word))
                    else:
                        at = runs[run] = n + len(fresh)
                        fresh.append(ids)
            if len(run) < len(low) and run in runs:
                tail = low[len(run) :]
                end = marks.get(tail)
                if end is None:
                    end = marks[tail] = n + len(fresh)
                    fresh.append(encoder._whole(tail))
            parts += (at, end)
        if fresh:
            ends = self.ends[-1] + np.cumsum(np.fromiter(map(len, fresh), np.int32, len(fresh)), dtype=np.int32)
            self.ids = np.concatenate((self.ids, np.fromiter(chain.from_iterable(fresh), np.uint32, int(ends[-1] - self.ends[-1]))))
            self.ends = np.concatenate((self.ends, ends))
        both = pa.ListArray.from_arrays(pa.array(self.ends), pa.array(self.ids)).take(pa.array(np.array(parts, np.int32)))
        return pa.ListArray.from_arrays(pa.array(both.offsets.to_numpy()[::2]), both.flatten())
