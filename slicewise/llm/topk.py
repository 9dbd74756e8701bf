"""Exact top-k inner-product search with a paged M-tree, searched best first.

Vectors become points of a metric space by one more coordinate, sqrt(M - |x|^2) with M the largest squared length: for a query with 0
there, Euclidean distance falls as the inner product grows. The top page of the tree holds routing points learned on a
bounded sample (``SAMPLE`` rows) with their covering radii; each routes to shards of about ``SHARD`` vectors (a routing
point with more is salted), each the written pages of a subtree whose nodes hold at most ``PAGE`` entries with covering
radii and distances to the parent. A query searches one shard of its nearest routing point, then the shards whose
covering radius lets them hold something as good as its k-th score. In a shard, nodes wait in a queue by their
best possible score; stored parent distances rule entries out by the triangle inequality before any distance is
computed. Scores are integer, bounds are kept half a unit wide of rounding, so results are exact; every row is indexed.

Defined results: vectors that are null, empty or hold null or non-finite components take no part; vectors of
different lengths are not compared, each length with a query has an index of its own; rows with the query's own id are not candidates for it; ties go to the smaller id; with fewer candidates than k all are
returned; a repeated query row is one query, a repeated candidate row counts as often as it occurs. Components must be below 2^26.
"""

from __future__ import annotations

import heapq
import io

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import draw, staged

SAMPLE, ROUTES, ROWS_PER_ROUTE = 4096, 256, 2000
SHARD, PAGE, FAN = 4096, 64, 8


def integer_vectors(vectors: DataFrame, vector: str, scale: int = 1024) -> Column:
    """floor(scale * x) of each component as long; null where the vector takes no part."""
    v = F.col(vector)
    bad = v.isNull() | F.exists(v, lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == float("inf")))
    return F.when(~bad & (F.size(v) > 0), F.transform(v, lambda x: F.floor(x.cast("double") * scale)))


def _matrix(column) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return flat.flatten().to_numpy(zero_copy_only=False).astype(np.int64).reshape(len(flat), -1)


def _lift(x: np.ndarray, most: float) -> np.ndarray:
    f = x.astype(np.float64)
    return np.column_stack([f, np.sqrt(np.maximum(0.0, most - (f * f).sum(1)))])


def spread(points: np.ndarray, k: int) -> np.ndarray:
    """Rows of up to k points far from one another."""
    chosen = [0]
    d = np.linalg.norm(points - points[0], axis=1)
    while len(chosen) < k and d.max() > 0:
        chosen.append(int(d.argmax()))
        d = np.minimum(d, np.linalg.norm(points - points[chosen[-1]], axis=1))
    return np.array(chosen)


def build_tree(points: np.ndarray, router: np.ndarray, page: int = PAGE, fan: int = FAN) -> dict[str, np.ndarray]:
    """Pages of a tree over the rows of ``points``: for each node its routing point, radius, distance to the parent's, children or rows."""
    rows = np.arange(len(points))
    nodes, order = [], []

    def add(members: np.ndarray, center: np.ndarray, parent: np.ndarray) -> int:
        me = len(nodes)
        d = np.linalg.norm(points[members] - center, axis=1)
        node = {"center": center, "radius": d.max() if len(d) else 0.0, "up": float(np.linalg.norm(center - parent)), "first": 0, "n": 0, "kids": []}
        nodes.append(node)
        if len(members) <= page:
            node["first"], node["n"] = sum(map(len, order)), len(members)
            order.append(members)
            return me
        own = points[members]
        heads = spread(own[:: max(1, len(own) // 512)], fan)
        heads = (np.arange(0, len(own), max(1, len(own) // 512)))[heads]
        near = np.argmin(((own[:, None, :] - own[heads][None]) ** 2).sum(2), axis=1) if len(own) * len(heads) < 40_000 else np.argmin(np.stack([((own - own[h]) ** 2).sum(1) for h in heads], 1), axis=1)
        if len(heads) < 2 or np.bincount(near).max() > 0.98 * len(own):  # copies of one point: cut by count
            near = np.arange(len(own)) * fan // len(own)
        for c in np.unique(near):
            part = members[near == c]
            node["kids"].append(add(part, points[part].mean(0), center))
        return me

    add(rows, router, router)
    kids = [np.array(n["kids"], np.int32) for n in nodes]
    order = np.concatenate(order) if order else rows
    parent_of_row = np.zeros(len(points))
    for n in nodes:
        if n["n"]:
            m = order[n["first"] : n["first"] + n["n"]]
            parent_of_row[m] = np.linalg.norm(points[m] - n["center"], axis=1)
    return {"center": np.stack([n["center"] for n in nodes]), "radius": np.array([n["radius"] for n in nodes]), "up": np.array([n["up"] for n in nodes]), "first": np.array([n["first"] for n in nodes]), "n": np.array([n["n"] for n in nodes]), "kids": np.concatenate(kids) if kids else np.zeros(0, np.int32), "kid_at": np.concatenate(([0], np.cumsum([len(k) for k in kids]))), "order": order, "row_up": parent_of_row[order]}


class Search:
    """Best-first search of one shard's pages."""

    def __init__(self, tree: dict, ids: np.ndarray, vectors: np.ndarray, most: float):
        self.t, self.ids, self.x, self.most = tree, ids[tree["order"]], vectors[tree["order"]], most
        self.distances = 0

    def run(self, qid: int, q: np.ndarray, k: int, floor: float) -> list[tuple[int, int]]:
        """(score, id) of the k best of score >= floor, by score falling, then id."""
        t = self.t
        point = np.append(q.astype(np.float64), 0.0)
        whole = float(q.astype(np.float64) @ q) + self.most
        slack = 0.5 + 1e-9 * whole
        reach = lambda worst: np.sqrt(max(0.0, whole - 2 * (worst - slack))) if worst > -np.inf else np.inf
        best: list[tuple[int, int]] = []  # a heap of (score, -id)
        worst = floor
        d0 = float(np.linalg.norm(t["center"][0] - point))
        queue = [(max(0.0, d0 - t["radius"][0]), 0, d0)]
        while queue:
            least, node, d = heapq.heappop(queue)
            if least > reach(worst):
                break
            if t["n"][node]:
                a, b = t["first"][node], t["first"][node] + t["n"][node]
                may = np.flatnonzero(np.abs(d - t["row_up"][a:b]) <= reach(worst)) + a
                self.distances += len(may)
                for s, i in zip((self.x[may] @ q).tolist(), self.ids[may].tolist()):
                    if i != qid and s >= worst:
                        if len(best) < k:
                            heapq.heappush(best, (s, -i))
                        elif (s, -i) > best[0]:
                            heapq.heapreplace(best, (s, -i))
                        if len(best) == k:
                            worst = max(worst, best[0][0])
                continue
            kids = t["kids"][t["kid_at"][node] : t["kid_at"][node + 1]]
            kids = kids[np.abs(d - t["up"][kids]) - t["radius"][kids] <= reach(worst)]
            if len(kids):
                self.distances += len(kids)
                dk = np.linalg.norm(t["center"][kids] - point, axis=1)
                for x, c, dc in zip(np.maximum(0.0, dk - t["radius"][kids]).tolist(), kids.tolist(), dk.tolist()):
                    heapq.heappush(queue, (x, c, dc))
        return sorted(((s, -i) for s, i in best), key=lambda v: (-v[0], v[1]))


def _pages(routes: np.ndarray, most: float):
    def run(group: pa.Table) -> pa.Table:
        ids, x = group.column("id").to_numpy(), _matrix(group.column("v"))
        route, salt = group.column("route")[0].as_py(), group.column("salt")[0].as_py()
        tree = build_tree(_lift(x, most), routes[route])
        kept = io.BytesIO()
        np.savez(kept, ids=ids, x=x.astype(np.int32), **tree)
        return pa.table({"route": pa.array([route], pa.int32()), "salt": pa.array([salt], pa.int32()), "n": pa.array([len(ids)], pa.int64()), "radius": [float(tree["radius"][0])], "pages": pa.array([kept.getvalue()], pa.binary())})

    return run


def build(vectors: DataFrame, key: str = "vec_id", vector: str = "v") -> tuple[DataFrame, np.ndarray, float, dict]:
    """The index of all rows of key, integer vector: written shards, routing points, M, and of each route (shards, covering radius)."""
    squared = F.aggregate(vector, F.lit(0).cast("long"), lambda a, x: a + x * x)
    n, most = vectors.agg(F.count("*"), F.max(squared)).first()
    most = float(most or 0)
    sample = vectors.where(draw(F.col(key)) < SAMPLE / max(n, 1)).select(vector).limit(2 * SAMPLE).collect() or vectors.select(vector).limit(1).collect()
    points = _lift(np.array([r[0] for r in sample], np.int64), most)
    routes = points[spread(points, max(1, min(ROUTES, n // ROWS_PER_ROUTE)))]

    def assign(batches):
        for b in batches:
            p = _lift(_matrix(b.column(1)), most)
            near = np.argmin(np.stack([((p - r) ** 2).sum(1) for r in routes], 1), axis=1)
            yield pa.record_batch([*b.columns, pa.array(near, pa.int32())], names=["id", "v", "route"])

    routed = staged(vectors.select(F.col(key).cast("long").alias("id"), F.col(vector).alias("v")).mapInArrow(assign, "id long, v array<bigint>, route int"), "routed")
    shards = {r["route"]: max(1, -(-r["count"] // SHARD)) for r in routed.groupBy("route").count().collect()}  # at most ROUTES
    salts = F.element_at(F.create_map(*(F.lit(x) for p in shards.items() for x in p)), F.col("route"))
    dealt = routed.withColumn("salt", F.pmod(F.xxhash64(F.col("id"), F.monotonically_increasing_id()), salts).cast("int"))
    index = staged(dealt.groupBy("route", "salt").applyInArrow(_pages(routes, most), "route int, salt int, n long, radius double, pages binary"), "mtree")
    cover = {r["route"]: (shards[r["route"]], r["radius"]) for r in index.groupBy("route").agg(F.max("radius").alias("radius")).collect()}
    return index, routes, most, cover


def search(queries: DataFrame, index, k: int = 10) -> DataFrame:
    """query_id, rank, vec_id, score. queries: id long, v array of long; index: what ``build`` returned."""
    shards, routes, most, cover = index
    block = "route int, salt int, qid array<bigint>, q array<array<bigint>>, floor array<double>"

    def as_blocks(route, salt, ids, x, floor):
        rows: dict[tuple[int, int], list[int]] = {}
        for i, (r, s) in enumerate(zip(route, salt)):
            rows.setdefault((r, s), []).append(i)
        keys = list(rows)
        return pa.record_batch([pa.array([r for r, _ in keys], pa.int32()), pa.array([s for _, s in keys], pa.int32()), pa.array([[ids[i] for i in rows[p]] for p in keys], pa.list_(pa.int64())), pa.array([[x[i] for i in rows[p]] for p in keys], pa.list_(pa.list_(pa.int64()))), pa.array([[floor[i] for i in rows[p]] for p in keys], pa.list_(pa.float64()))], names=["route", "salt", "qid", "q", "floor"])

    def home(batches):
        used = np.array(sorted(cover))
        for b in batches:
            x = _matrix(b.column(1))
            if len(x):
                q = np.column_stack([x.astype(np.float64), np.zeros(len(x))])
                near = used[np.argmin(np.stack([((q - routes[r]) ** 2).sum(1) for r in used], 1), axis=1)]
                yield as_blocks(near.tolist(), [0] * len(x), b.column(0).to_pylist(), x.tolist(), [float("-inf")] * len(x))

    def elsewhere(batches):
        for b in batches:
            x = _matrix(b.column(1))
            if not len(x):
                continue
            q = np.column_stack([x.astype(np.float64), np.zeros(len(x))])
            floor = np.array([float("-inf") if f is None else f for f in b.column(2).to_pylist()])
            whole = (x.astype(np.float64) ** 2).sum(1) + most
            d = np.stack([np.linalg.norm(q - routes[r], axis=1) for r in sorted(cover)], 1)
            route, salt, who = [], [], []
            nearest = np.argmin(d, axis=1)
            for c, r in enumerate(sorted(cover)):
                n, radius = cover[r]
                least = np.maximum(0.0, d[:, c] - radius - 1e-6 * (1 + radius))
                may = np.flatnonzero((whole - least**2) / 2 >= floor - 0.5 - 1e-9 * whole)
                for s in range(n):
                    here = may[nearest[may] != c] if s == 0 else may
                    route += [r] * len(here)
                    salt += [s] * len(here)
                    who += here.tolist()
            if who:
                ids = b.column(0).to_pylist()
                yield as_blocks(route, salt, [ids[i] for i in who], [x[i].tolist() for i in who], [float(floor[i]) for i in who])

    def look(batches):
        for b in batches:
            for i in range(len(b)):
                kept = np.load(io.BytesIO(b.column("pages")[i].as_py()))
                tree = {n: kept[n] for n in kept.files}
                find = Search(tree, tree["ids"], tree["x"].astype(np.int64), most)
                out = [(qid, v, s) for qid, q, f in zip(b.column("qid")[i].as_py(), b.column("q")[i].as_py(), b.column("floor")[i].as_py()) for s, v in find.run(qid, np.array(q, np.int64), k, f)]
                yield pa.record_batch([pa.array([o[j] for o in out], pa.int64()) for j in range(3)], names=["query_id", "vec_id", "score"])

    found = "query_id long, vec_id long, score long"
    near = staged(queries.mapInArrow(home, block).join(shards, ["route", "salt"]).select("pages", "qid", "q", "floor").mapInArrow(look, found), "nearest")
    bound = near.groupBy("query_id").agg(F.min("score").alias("s"), F.count("*").alias("c")).select(F.col("query_id").alias("id"), F.when(F.col("c") >= k, F.col("s").cast("double")).alias("floor"))
    rest = queries.join(bound, "id", "left").select("id", "v", "floor").mapInArrow(elsewhere, block).join(shards, ["route", "salt"]).select("pages", "qid", "q", "floor").mapInArrow(look, found)
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return near.unionByName(rest).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def top_k(vectors: DataFrame, is_query: Column, key: str = "vec_id", vector: str = "embedding", k: int = 10, scale: int = 1024) -> DataFrame:
    """The k rows of highest integer inner product for each row of ``vectors`` that ``is_query`` marks."""
    x = vectors.where(F.col(key).isNotNull()).select(F.col(key), integer_vectors(vectors, vector, scale).alias("v"), is_query.alias("_q")).where(F.col("v").isNotNull())
    sizes = x.groupBy(F.size("v").alias("n")).agg(F.max("_q").alias("asked")).where("asked").orderBy("n").collect()
    found = vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score long") if not sizes else None
    for size in sizes:
        part = x.where(F.size("v") == size["n"])
        queries = part.where("_q").select(F.col(key).cast("long").alias("id"), "v").dropDuplicates(["id"])
        best = search(queries, build(part, key, "v"), k)
        found = best if found is None else found.unionByName(best)
    return found
