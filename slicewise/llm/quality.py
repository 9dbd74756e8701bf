"""Quality rules: text statistics and a learned decision list over them, all in DataFrame functions.

``measures`` gives the statistics of each whole text. ``learn`` grows rules by sequential covering: the condition
``measure > t`` or ``measure <= t`` of the highest information gain is added until a rule covers no good row, the rule is
pruned back on rows set aside, kept if it is precise there, and what it covers is taken away. Counts come from Spark
aggregates over measures cut at approximate percentiles; the driver sees those counts alone. ``verdict`` is the list as
one ordered CASE expression.

The fit uses at most about ``max_rows`` labelled rows, chosen by a hash of the key, without those the base rule rejects. Defined results: a null text has no
words; without labels, or with one class only, the list is empty and keeps what the base rule keeps; repeated rows
are measured one by one.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD_GAP, computed, draw, let, staged

WINDOW = 8
#: How many bad rows a good one weighs as.
CAUTION = 4
MEASURES = ("n_words", "word_size", "symbol_share", "dup_line_share", "repeat_share", "upper_share", "distinct_share", "mark_share")
CUTS = (0.002, 0.005, 0.01, 0.02, 0.04, 0.06, 0.08, 0.1, 0.13, 0.17, 0.25, 0.5, 0.75, 0.83, 0.87, 0.9, 0.92, 0.94, 0.96, 0.98, 0.99, 0.995, 0.998)


@dataclass(frozen=True)
class Condition:
    measure: str
    above: bool
    cut: int

    def column(self) -> Column:
        return F.col(self.measure) > self.cut if self.above else F.col(self.measure) <= self.cut

    def __str__(self) -> str:
        return f"{self.measure} {'>' if self.above else '<='} {self.cut}"


def _covered(g: Column) -> Column:
    """Words in the windows whose hash occurs twice or more in ``g``, the hashes of all windows in order."""
    pairs = F.sort_array(F.transform(g, lambda x, i: F.struct(x.alias("x"), i.alias("i"))))
    twice = lambda s: F.transform(s, lambda e, k: F.when((e["x"] == F.get(s, k - 1)["x"]) | (e["x"] == F.get(s, k + 1)["x"]), e["i"]))
    places = F.sort_array(F.array_compact(let(pairs, twice)))
    new = lambda p: F.transform(p, lambda x, k: F.least(F.lit(WINDOW), F.coalesce(F.get(p, k + 1) - x, F.lit(WINDOW))))
    return F.aggregate(let(places, new), F.lit(0), lambda a, x: a + x)


def measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed and the shares of ``MEASURES``."""
    out = computed(docs, _t=F.coalesce(F.col(text), F.lit("")))
    out = computed(out, _w=F.array_remove(F.split("_t", WORD_GAP), ""), _l=F.filter(F.split("_t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")))
    gone = lambda pattern: F.length("_t") - F.length(F.regexp_replace("_t", pattern, ""))
    hashes = F.transform("_w", lambda w: F.xxhash64(w))
    windows = let(hashes, lambda h: F.transform(F.sequence(F.lit(1), F.size(h) - (WINDOW - 1)), lambda i: F.xxhash64(F.slice(h, i, WINDOW))))
    out = computed(
        out,
        n_words=F.size("_w").cast("long"),
        word_chars=F.length(F.regexp_replace("_t", WORD_GAP, "")).cast("long"),
        n_symbols=gone(r"[#*$%&|<>]").cast("long"),
        n_dup_lines=(F.size("_l") - F.size(F.array_distinct("_l"))).cast("long"),
        _lines=F.size("_l"),
        _upper=gone(r"\p{Lu}"),
        _marks=gone(r"[!?.,;:]"),
        _distinct=F.size(F.array_distinct("_w")),
        n_repeat_words=F.when(F.size("_w") > WINDOW, let(windows, lambda g: F.when(F.size(F.array_distinct(g)) < F.size(g), _covered(g)).otherwise(F.lit(0)))).otherwise(0).cast("long"),
    ).drop("_t", "_l", "_w")
    n, lines = F.greatest(F.col("n_words"), F.lit(1)), F.greatest(F.col("_lines"), F.lit(1))
    share = lambda a, b, k=1000: F.floor(k * a / b)
    return computed(
        out,
        base_failed=(F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words")),
        word_size=share(F.col("word_chars"), n, 100),
        symbol_share=share(F.col("n_symbols"), n),
        dup_line_share=share(F.col("n_dup_lines"), lines),
        repeat_share=share(F.col("n_repeat_words"), n),
        upper_share=share(F.col("_upper"), F.greatest(F.col("word_chars"), F.lit(1))),
        distinct_share=share(F.col("_distinct"), n),
        mark_share=share(F.col("_marks"), n),
    ).drop("_lines", "_upper", "_marks", "_distinct")


def learn(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "quality", max_rows: int = 20_000, max_rules: int = 8, max_conditions: int = 4, precision: float = 0.99) -> list[list[Condition]]:
    """Ordered rules, each a conjunction; a text that meets any is rejected."""
    known = labels.where(F.col(label).isNotNull() & F.col(key).isNotNull()).select(F.col(key).alias("_k"), (F.col(label) == 0).alias("bad")).distinct()
    seen = {r["bad"]: r["n"] for r in known.groupBy("bad").agg(F.count("*").alias("n")).collect()}
    if len(seen) < 2:
        return []
    chosen = known.where(draw(F.col("_k")) < max_rows / sum(seen.values()))
    rows = staged(measures(docs.select(F.col(key).alias("_k"), F.col(text).alias("_text")).join(F.broadcast(chosen), "_k"), "_text").where(~F.col("base_failed")).select(*MEASURES, "bad", (F.pmod(F.xxhash64("_k", F.lit(3)), F.lit(3)) == 0).alias("aside")), "quality-sample")
    cuts = rows.agg(*(F.percentile_approx(m, list(CUTS), 2000).alias(m) for m in MEASURES)).first()
    if cuts is None or cuts[0] is None:
        return []
    cuts = {m: sorted({int(x) for x in cuts[m]}) for m in MEASURES}
    above = lambda m: sum(((F.col(m) > c).cast("int") for c in cuts[m]), F.lit(0))
    rows = staged(rows.select("*", F.array(*(F.struct(F.lit(m).alias("m"), above(m).alias("b")) for m in MEASURES)).alias("cell")).coalesce(4), "quality-cells")
    rules: list[list[Condition]] = []
    left = F.lit(True)
    failed: set[tuple[str, bool]] = set()  # first conditions that led to no rule
    while len(rules) < max_rules and len(failed) < 6:
        grown = _grow(rows.where(~F.col("aside") & left), cuts, max_conditions, failed)
        if not grown:
            break
        rule = _prune(rows.where(F.col("aside") & left), grown, precision)
        if not rule:
            failed.add((grown[0].measure, grown[0].above))
            continue
        rules.append(rule)
        left = left & ~_all(rule)
    return rules


def _all(rule: list[Condition]) -> Column:
    out = F.lit(True)
    for c in rule:
        out = out & c.column()
    return out


def _worth(bad: int, good: int) -> float:
    return math.log2((bad + 1) / (bad + CAUTION * good + 2))


def _grow(rows: DataFrame, cuts: dict[str, list[int]], most: int, barred: set[tuple[str, bool]]) -> list[Condition]:
    rule: list[Condition] = []
    while len(rule) < most:
        counts = rows.where(_all(rule)).select("bad", F.explode("cell").alias("c")).groupBy("c.m", "c.b").agg(F.count_if("bad").alias("p"), F.count_if(~F.col("bad")).alias("n")).collect()
        cell = {(r["m"], r["b"]): (r["p"], r["n"]) for r in counts}
        p0, n0 = (sum(v[i] for (m, _), v in cell.items() if m == MEASURES[0]) for i in (0, 1))
        if not p0 or not n0:
            break
        best, gain = None, 1e-9
        for m in MEASURES:
            p1 = n1 = 0
            for b, c in enumerate(cuts[m]):
                p, n = cell.get((m, b), (0, 0))
                p1, n1 = p1 + p, n1 + n
                for up, x, y in ((False, p1, n1), (True, p0 - p1, n0 - n1)):
                    if x and (rule or (m, up) not in barred) and (g := x * (_worth(x, y) - _worth(p0, n0))) > gain:
                        best, gain = Condition(m, up, c), g
        if best is None or best in rule:
            break
        rule.append(best)
    return rule


def _prune(rows: DataFrame, rule: list[Condition], precision: float) -> list[Condition]:
    """The prefix of the highest worth on the rows set aside, if it is precise there; else none."""
    if not rule:
        return []
    met = [_all(rule[: i + 1]) for i in range(len(rule))]
    got = rows.agg(*(f for i, m in enumerate(met) for f in (F.count_if(m & F.col("bad")).alias(f"p{i}"), F.count_if(m & ~F.col("bad")).alias(f"n{i}")))).first()
    best = max(range(len(rule)), key=lambda i: ((got[f"p{i}"] - got[f"n{i}"]) / (got[f"p{i}"] + got[f"n{i}"] + 1), -i))
    p, n = got[f"p{best}"], got[f"n{best}"]
    return rule[: best + 1] if p >= 3 and p >= precision * (p + n) else []


def verdict(rules: list[list[Condition]]) -> Column:
    """Number (from 1) of the first rule met, 0 if none: one ordered conditional over the measures."""
    out = None
    for i, rule in enumerate(rules):
        out = (F if out is None else out).when(_all(rule), F.lit(i + 1))
    return F.lit(0) if out is None else out.otherwise(0)


def judge(docs: DataFrame, labels: DataFrame, text: str = "text", **fit_options) -> DataFrame:
    """``docs`` with the measures, ``rule`` and ``kept``."""
    rules = learn(docs, labels, text=text, **fit_options)
    return measures(docs, text).withColumn("rule", verdict(rules)).withColumn("kept", ~F.col("base_failed") & (F.col("rule") == 0))
