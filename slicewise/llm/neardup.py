"""Near-duplicate documents by MinHash with tensored banding, links confirmed on full shingle sets.

A text's set holds its distinct shingles of ``SHINGLE`` words (all of them as one if there are fewer). Two collections A
and B of ``FACTORS`` hashes, each made of ``ROWS`` minhashes, stand for FACTORS * FACTORS tables: the key of table (i, j)
is the pair (A_i, B_j). So 2 * FACTORS * ROWS = 256 minhashes do the work of FACTORS^2 tables of 2 * ROWS = 8, which
would take 8,192. A pair of similarity s is missed with probability 1 - (1 - (1 - s^ROWS)^FACTORS)^2: 1e-5 at 0.75.

Documents of equal sets are one class, and only classes are compared. Keys are formed lazily: classes meet by A_i, and
B is compared within such a group, whose members are joined to forests by exact tests; groups with the same members are
worked once. A group of more than ``GROUP`` members is dealt out by the whole key (A_i, B_j); what is still larger is
worked in blocks, and then, with the components known, the members outside the group's largest component meet every
block. So no link between different texts is lost to a group's size, and no group is held whole by a task. Within a
group an estimate of the similarity from the 256 minhashes (one byte each) spares exact tests; it lets pass everything
above 0.55, seven standard deviations below the threshold (a miss of 1e-12, nothing beside the banding's).

Defined results: null and empty texts have the empty set and link with nothing; a row with a null key is compared with
nothing, has a null component and is kept; rows repeated with the same key and text are one document, each row marked alike
(``deduplicated`` keeps one of them); texts that share a key are documents of their own, though ``classes`` can only name the key.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import extended, free_name, staged

SHINGLE = 5
THRESHOLD = 75
FACTORS, ROWS = 32, 4
GROUP = 2048
ESTIMATE = 0.55
CACHED_WORDS = 1_000_000
_MIX = np.uint64(0x9E3779B97F4A7C15)


class _WordHashes(dict):
    def __missing__(self, word):
        import xxhash

        if len(self) > CACHED_WORDS:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word)
        return h


def shingles(text: str | None, seen: dict, size: int = SHINGLE) -> np.ndarray:
    """The set of the text's shingles, as sorted 64-bit hashes. Only A-Z are lowered; words end at space and U+0009 to U+000D."""
    words = (text or "").encode().lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(seen.__getitem__, words), np.uint64, len(words))
    k = min(size, len(h))
    n = len(h) - k + 1
    out = np.zeros(n, np.uint64)
    for i in range(k):
        out = (out ^ (out >> np.uint64(29))) * np.uint64(0xD6E8FEB86659FD93) + h[i : i + n]
    out ^= out >> np.uint64(31)
    out *= np.uint64(0xBF58476D1CE4E5B9)
    return np.unique(out ^ (out >> np.uint64(30)))


def _seeds() -> tuple[np.ndarray, np.ndarray]:
    g = np.random.default_rng(75)
    draw = lambda: g.integers(0, 2**63, 2 * FACTORS * ROWS, dtype=np.uint64)
    return draw(), draw() * np.uint64(2) + np.uint64(1)


def minhashes(s: np.ndarray, seeds) -> np.ndarray:
    x, a = seeds
    best = np.full(len(x), np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(s), 1024):
        best = np.minimum(best, ((s[i : i + 1024, None] ^ x) * a).min(0))
    return best


def collections(m: np.ndarray) -> np.ndarray:
    """The 2 * FACTORS hashes of ROWS minhashes each, with the hash's number mixed in: A, then B."""
    b = m.reshape(2 * FACTORS, ROWS)
    h = np.arange(1, 2 * FACTORS + 1, dtype=np.uint64) * _MIX
    for k in range(ROWS):
        h = (h ^ (h >> np.uint64(31))) * np.uint64(0xD6E8FEB86659FD93) + (b[:, k] ^ (b[:, k] >> np.uint64(29)))
    return (h ^ (h >> np.uint64(32))).view(np.int64)


def _digest(s: np.ndarray) -> bytes:
    import xxhash

    return xxhash.xxh3_128_digest(s.tobytes())


def _signatures(batches):
    seen, seeds = _WordHashes(), _seeds()
    for b in batches:
        n, digest, a, bb = [], [], [], []
        for t in b.column(1).to_pylist():
            s = shingles(t, seen)
            n.append(len(s))
            digest.append(_digest(s) if len(s) else None)
            c = collections(minhashes(s, seeds)) if len(s) else np.zeros(0, np.int64)
            a.append(c[:FACTORS])
            bb.append(c[FACTORS:])
        yield pa.record_batch([b.column(0), pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array(a, pa.list_(pa.int64())), pa.array(bb, pa.list_(pa.int64()))], names=["key", "n_shingles", "node", "a", "b"])


def _with_sets(batches):
    """A row per group of a class: its size, full set, B and one byte of each minhash."""
    seen, seeds = _WordHashes(), _seeds()
    for b in batches:
        groups, pick, size, sets, near, second = b.column(2), [], [], [], [], []
        for i, (node, t) in enumerate(zip(b.column(0).to_pylist(), b.column(1).to_pylist())):
            s = shingles(t, seen)
            if not len(s) or _digest(s) != node:
                continue  # another text under the same key
            m = minhashes(s, seeds)
            pick.append(i)
            size.append(len(s))
            sets.append(s.tobytes())
            near.append((m >> np.uint64(40)).astype(np.uint8).tobytes())
            second.append(collections(m)[FACTORS:].astype(np.uint32).tobytes())
        if not pick:
            continue
        lists = groups.take(pa.array(pick))
        rep = np.repeat(np.arange(len(pick)), np.diff(lists.offsets.to_numpy()))
        at, rep = pa.array(np.array(pick)[rep]), pa.array(rep)
        g = lists.flatten()
        cols = {"grp": g.field(0), "block": g.field(1), "label": g.field(2), "node": b.column(0).take(at)}
        for name, v, kind in (("size", size, pa.int64()), ("set", sets, pa.binary()), ("near", near, pa.binary()), ("second", second, pa.binary())):
            cols[name] = pa.array(v, kind).take(rep)
        yield pa.record_batch(list(cols.values()), names=list(cols))


def _find(parent: list[int], x: int) -> int:
    while parent[x] != x:
        parent[x] = parent[parent[x]]
        x = parent[x]
    return x


def _common(x: np.ndarray, y: np.ndarray) -> int:
    """Size of the intersection of two sorted sets."""
    if len(x) > len(y):
        x, y = y, x
    at = np.searchsorted(y, x)
    at[at == len(y)] = 0
    return int((y[at] == x).sum())


def _links(threshold: int):
    def run(group: pa.Table) -> pa.Table:
        """Edges of a forest that joins what the group's exact links join. Members with one label are joined already."""
        node = group.column("node").to_pylist()
        first = np.array(sorted({v: i for i, v in enumerate(node)}.values()))
        node = [node[i] for i in first]
        label = group.column("label").to_pylist()
        label = [label[i] for i in first]
        size = group.column("size").to_numpy()[first]
        raw = group.column("set")
        sets = [np.frombuffer(raw[int(i)].as_buffer(), np.uint64) for i in first]
        near = np.stack([np.frombuffer(group.column("near")[int(i)].as_buffer(), np.uint8) for i in first])
        second = np.stack([np.frombuffer(group.column("second")[int(i)].as_buffer(), np.uint32) for i in first])
        parent, by = list(range(len(node))), {}
        for i, v in enumerate(label):
            if v is not None:
                parent[i] = by.setdefault(v, i)
        left, right = [], []
        for i in range(len(node) - 1):
            fits = (100 * np.minimum(size[i + 1 :], size[i]) >= threshold * np.maximum(size[i + 1 :], size[i])) & (second[i + 1 :] == second[i]).any(1)
            js = np.flatnonzero(fits) + i + 1
            if len(js):
                alike = (near[js] == near[i]).mean(1)
                js = js[alike >= ESTIMATE]
            for j in js.tolist():
                x, y = _find(parent, i), _find(parent, j)
                if x != y:
                    k = _common(sets[i], sets[j])
                    if 100 * k >= threshold * (int(size[i]) + int(size[j]) - k):
                        parent[x] = y
                        left.append(node[i])
                        right.append(node[j])
        return pa.table({"x": pa.array(left, pa.binary()), "y": pa.array(right, pa.binary())})

    return run


def _meet(members: DataFrame, reps: DataFrame, docs: DataFrame, key: str, text: str, threshold: int) -> DataFrame:
    """members: grp, block, node, label. Edges found within each (grp, block)."""
    wanted = members.groupBy("node").agg(F.collect_list(F.struct("grp", "block", "label")).alias("groups")).join(reps, "node")
    texts = docs.where(F.col(key).isNotNull()).select(F.col(key).alias("rep"), F.col(text).alias("t"))
    full = texts.join(wanted, "rep").select("node", "t", "groups").mapInArrow(_with_sets, "grp long, block int, label binary, node binary, size long, set binary, near binary, second binary")
    return full.groupBy("grp", "block").applyInArrow(_links(threshold), "x binary, y binary")


def _groups(keyed: DataFrame) -> DataFrame:
    """Of grp, node: the groups of two or more, one for all with the same members; n: members."""
    met = keyed.groupBy("grp").agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("node")).alias("who"), F.min("node").alias("least")).where("n > 1")
    return met.groupBy("n", "who", "least").agg(F.min("grp").alias("grp")).select("grp", "n")


def components(edges: DataFrame) -> DataFrame:
    """node, label: the least node reachable, for each node with an edge. Runs until no label moves, which labels that only fall must reach.

    In each round the least label of a label beside a node goes to the node and to the node's own label, so whole trees
    of labels hook onto one another, and each node jumps to the label of its label.
    """
    both = staged(edges.select(F.col("x").alias("a"), F.col("y").alias("b")).union(edges.select("y", "x")).distinct(), "edges")
    labels = staged(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("label")), "labels")
    while True:
        up = labels.select(F.col("node").alias("_n"), F.col("label").alias("far"))
        known = labels.join(up, labels.label == up._n).select("node", "label", "far")
        seen = both.join(known.select(F.col("node").alias("b"), "far"), "b").groupBy("a").agg(F.min("far").alias("m"))
        own = known.join(seen, known.node == seen.a).select("node", "label", F.least("far", "m").alias("new"))
        offers = own.select("node", F.col("label").alias("old"), "new").unionByName(own.select(F.col("label").alias("node"), F.lit(None).cast("binary").alias("old"), "new"))
        new = staged(offers.groupBy("node").agg(F.max("old").alias("old"), F.min("new").alias("label")), "labels")
        moved = new.where("label <> old").limit(1).count()
        labels = new.select("node", "label")
        if not moved:
            return labels


def _resolved(docs: DataFrame, key: str, text: str, threshold: int, group: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """key, n_shingles, node of every row; node, rep (the least key of a class); node, component of every class."""
    sig = staged(docs.select(F.col(key).alias("key"), F.col(text).alias("t")).mapInArrow(_signatures, extended(docs.select(F.col(key).alias("key")).schema, "n_shingles long, node binary, a array<long>, b array<long>")), "signatures")
    named = sig.where("node is not null and key is not null")
    reps = staged(named.groupBy("node").agg(F.min("key").alias("rep")), "classes")
    own = named.select("node", F.col("key").alias("rep"), "a", "b").join(reps, ["node", "rep"], "left_semi")
    keyed = own.select("node", F.explode("a").alias("grp")).distinct()
    met = staged(_groups(keyed), "groups")
    small = keyed.join(met.where(F.col("n") <= group).select("grp"), "grp").select("grp", F.lit(0).alias("block"), "node", F.lit(None).cast("binary").alias("label"))
    edges = staged(_meet(small, reps, docs, key, text, threshold), "links")
    large = met.where(F.col("n") > group)
    if large.limit(1).count():
        # the whole key (A_i, B_j) for groups that are too large
        pairs = own.select("node", "b", F.explode("a").alias("grp")).join(large.select("grp"), "grp").select("node", F.col("grp").alias("first"), F.explode("b").alias("second")).select("node", F.xxhash64("first", "second").alias("grp")).distinct()
        pairs = staged(pairs, "table-keys")
        met2 = staged(_groups(pairs), "groups")
        dealt = pairs.join(met2, "grp").withColumn("blocks", F.ceil(F.col("n") / group).cast("int")).withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
        dealt = staged(dealt, "dealt")
        plain = dealt.select("grp", "block", "node", F.lit(None).cast("binary").alias("label"))
        edges = staged(edges.unionByName(_meet(plain, reps, docs, key, text, threshold)), "links")
        split = dealt.where("blocks > 1")
        if split.limit(1).count():
            known = split.join(components(edges), "node", "left").withColumn("label", F.coalesce("label", "node"))
            sizes = known.groupBy("grp", "label").agg(F.count("*").alias("c"))
            most = sizes.groupBy("grp").agg(F.max_by("label", F.struct("c", "label")).alias("most"))
            again = known.join(most, "grp").withColumn("block", F.explode(F.when(F.col("label") == F.col("most"), F.array("block")).otherwise(F.sequence(F.lit(0), F.col("blocks") - 1)))).select("grp", "block", "node", "label")
            edges = staged(edges.unionByName(_meet(again, reps, docs, key, text, threshold)), "links")
    labels = components(edges)
    at = reps.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
    least = at.groupBy("label").agg(F.min("rep").alias("component"))
    of_class = at.join(least, "label").select("node", "component")
    return sig.select("key", "n_shingles", "node"), reps, of_class


def classes(docs: DataFrame, key: str = "doc_id", text: str = "text", threshold: int = THRESHOLD, group: int = GROUP) -> DataFrame:
    """key, n_shingles, component (the least key reachable), kept (whether that is its own): a row per row of ``docs``."""
    sig, _, of_class = _resolved(docs, key, text, threshold, group)
    out = sig.join(of_class, "node", "left").withColumn("component", F.when(F.col("key").isNotNull(), F.coalesce("component", "key")))
    return out.select(F.col("key").alias(key), "n_shingles", "component", F.coalesce(F.col("component") == F.col("key"), F.lit(True)).alias("kept"))


def _digests(batches):
    seen = _WordHashes()
    for b in batches:
        *own, texts = b.columns
        sets = [shingles(t, seen) for t in texts.to_pylist()]
        yield pa.record_batch([*own, pa.array([_digest(s) if len(s) else b"" for s in sets], pa.binary())], names=b.schema.names)


def deduplicated(docs: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """``docs`` with one document of each component, that of the least key, and one row of each document. Of a key with several texts
    each text stands for itself; rows without a key stay, as do those without words, of which one a key."""
    sig, reps, of_class = _resolved(docs, key, text, **{"threshold": THRESHOLD, "group": GROUP, **options})
    gone = sig.where("key is not null").join(of_class, "node").where("component <> key").select("key", "node")
    repeated = staged(sig.where("key is not null").groupBy("key").agg(F.count("*").alias("n")).where("n > 1").select(F.col("key").alias("_key")), "repeated-keys")
    by_key = gone.select(F.col("key").alias("_gone"))
    if not repeated.limit(1).count():
        return docs.join(by_key, by_key["_gone"] == docs[key], "left_anti")
    # rows that share their key with another are told apart by their text
    name, mark = free_name(docs, "_row"), free_name(docs, "_node")
    alone = docs.join(repeated, docs[key] == repeated["_key"], "left_anti")
    alone = alone.join(by_key, by_key["_gone"] == alone[key], "left_anti")
    shared = docs.join(repeated, docs[key] == repeated["_key"], "left_semi")
    marked = shared.select(F.struct(*(shared[f"`{c}`"] for c in docs.columns)).alias(name), shared[key].alias("key"), shared[text].alias(mark))
    told = marked.mapInArrow(_digests, extended(marked.drop(mark).schema, f"{mark} binary")).dropDuplicates(["key", mark])
    least = of_class.join(reps, "node").where("rep = component").groupBy("component").agg(F.min("node").alias("node"))
    other = of_class.join(reps, "node").where("rep = component").select("node", F.col("rep").alias("key")).join(least, "node", "left_anti")
    told = told.join(gone.unionByName(other.select("key", "node")).select("key", F.col("node").alias(mark)), ["key", mark], "left_anti")
    return alone.unionByName(told.select(f"{name}.*"))
