"""Box tables on the given tables: a Spark frame and the same in SQL for each."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..model import BoxSpec

DAY = "date_diff('day', DATE '1995-01-01', CAST({} AS DATE))"
SPARK_DAY = "datediff(CAST({} AS DATE), DATE '1995-01-01')"


@dataclass(frozen=True)
class Carrier:
    table: str
    keys: tuple[str, ...]
    box: tuple[tuple[str, str], ...]  # (low, high) in SQL both engines read, with {day:column}
    domain: tuple[tuple[float, float], ...]  # what workloads spread over: fixed values

    @property
    def spec(self) -> BoxSpec:
        return BoxSpec(self.keys, len(self.box))

    def columns(self, spark: bool) -> str:
        day = SPARK_DAY if spark else DAY
        put = lambda e: re.sub(r"\{day:(\w+)\}", lambda m: day.format(m[1]), e)
        put = (lambda f: lambda e: re.sub(r"\{2\^32\}", "4294967296D" if spark else "4294967296e0", f(e)))(put)
        put = (lambda f: lambda e: re.sub(r"\{v(\d+)\}", lambda m: f"CAST(embedding[{int(m[1]) - 1 if spark else m[1]}] AS DOUBLE)", f(e)))(put)
        put = (lambda f: lambda e: re.sub(r"\{json_k\}", "CAST(get_json_object(props, '$.k') AS DOUBLE)" if spark else "CAST(json_extract_string(props, '$.k') AS DOUBLE)", f(e)))(put)
        put = (lambda f: lambda e: re.sub(r"\{sec\}", "((unix_micros(CAST(ts AS TIMESTAMP)) - 1704067200000000) / 1000000D)" if spark else "((epoch_us(ts) - 1704067200000000) / 1000000e0)", f(e)))(put)
        return ", ".join(f"CAST({put(e)} AS DOUBLE) AS {n}_{i}" for i, pair in enumerate(self.box) for n, e in zip(("lo", "hi"), pair))


def _uni(r: str, more: str = ("", "", "")) -> tuple[tuple[str, str], ...]:
    # fixed values: odd multipliers of the hash
    a, b = (2654435761, 2246822519, 3266489917), (668265263, 374761393, 1274126177)
    out = []
    for i in range(3):
        lo = f"((({r} * {a[i]}{more[i]}) % 4294967296) / {{2^32}} * 10000)"
        u = f"((({r} * {b[i]}) % 4294967296) / {{2^32}})"
        out.append((lo, f"{lo} + CASE WHEN {r} % 100 = 0 THEN 10 + 990 * {u} ELSE 1 + 9 * {u} END"))
    return tuple(out)


_LINE = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
_BIG = "(((l_orderkey * 8 + l_linenumber) * 20000 + l_partkey) % 2147483648)"
CARRIERS = {
    **{f"vec{d}p": Carrier("embeddings", ("vec_id",), tuple((f"{{v{i}}}", f"{{v{i}}}") for i in range(1, d + 1)), ((-0.4, 0.4),) * d) for d in range(4, 9)},
    "trade3": Carrier("lineitem", _LINE, (("l_extendedprice * (1 - l_discount)", "l_extendedprice * (1 + l_tax)"), ("{day:l_shipdate}", "{day:l_shipdate} + l_linenumber"), ("l_quantity", "l_quantity + l_linenumber")), ((0, 110000), (0, 2600), (0, 57))),
    "uni3": Carrier("orders", ("o_orderkey",), _uni("(o_orderkey + 1)"), ((0, 10000),) * 3),
    "uni3_big": Carrier("lineitem", _LINE, _uni(_BIG, tuple(f" + l_suppkey * {c}" for c in (97, 89, 83))), ((0, 10000),) * 3),
    "order2": Carrier("orders", ("o_orderkey",), (("{day:o_orderdate}", "{day:o_orderdate} + 1 + o_custkey % 30"), ("o_totalprice", "o_totalprice * 1.05e0")), ((0, 2600), (0, 520000))),
    "act3": Carrier("events", ("event_id",), (("{sec}", "{sec} + 60 * {json_k}"), ("user_id", "user_id"), ("value", "value * 1.1e0")), ((0, 2600000), (0, 150), (0, 100))),
    "vec3": Carrier("embeddings", ("vec_id",), tuple((f"least({{v{a}}}, {{v{a + 1}}})", f"greatest({{v{a}}}, {{v{a + 1}}})") for a in (1, 3, 5)), ((-0.4, 0.4),) * 3),
    "part2": Carrier("part", ("p_partkey",), (("p_size", "p_size"), ("p_retailprice", "p_retailprice")), ((0, 51), (900, 2100))),
    "doc1": Carrier("documents", ("doc_id",), (("n_chars", "n_chars"),), ((0, 20000),)),
    "price1": Carrier("orders", ("o_orderkey",), (("o_totalprice", "o_totalprice"),), ((0, 520000),)),
    "bal1": Carrier("(SELECT 0 AS kind, c_custkey AS key, c_acctbal AS bal FROM {customer} UNION ALL SELECT 1 AS kind, s_suppkey AS key, s_acctbal AS bal FROM {supplier})", ("kind", "key"), (("bal", "bal"),), ((-1000, 10000),)),
    "turn2": Carrier("conversations", ("conv_id", "turn"), (("conv_id", "conv_id + 1"), ("turn", "turn + length(text) / 100e0")), ((0, 200), (0, 12))),
    "page1": Carrier("pages", ("page_id",), (("least(length(url), length(html))", "greatest(length(url), length(html))"),), ((0, 20000),)),
}


def boxes(spark: SparkSession, sf_dir: str, name: str, payload: tuple[str, ...] = ()) -> DataFrame:
    c = CARRIERS[name]
    if "{" in c.table:
        rows = spark.sql(re.sub(r"\{(\w+)\}", lambda m: f"parquet.`{sf_dir}/{m[1]}.parquet`", c.table[1:-1]))
    else:
        rows = spark.read.parquet(f"{sf_dir}/{c.table}.parquet")
    return rows.selectExpr(*c.keys, *payload, *_parts(c.columns(True)))


def _parts(columns: str) -> list[str]:
    depth, out, cur = 0, [], ""
    for ch in columns:
        depth += (ch == "(") - (ch == ")")
        if ch == "," and not depth:
            out.append(cur.strip())
            cur = ""
        else:
            cur += ch
    return [*out, cur.strip()]


def boxes_sql(name: str, payload: tuple[str, ...] = ()) -> str:
    c = CARRIERS[name]
    return f"SELECT {', '.join((*c.keys, *payload))}, {c.columns(False)} FROM {c.table.replace('{', '').replace('}', '')}"
