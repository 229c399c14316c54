"""Personal data by candidate gradient boosting, in DataFrame expressions only.

Generators with high recall propose spans, which may overlap.  Four of them with their validity rules are the base: those spans are always
kept.  For every other candidate, features of format (kind, length, digits, separators, letter cases) and context (words and marks
just before) are binned.  The corpus is reduced to counts by feature combination and weak label (whether the
candidate passes its kind's own check), a table bounded by the bins.  Boosted trees are fitted to that table, calibrated, and written back as one
expression that scores candidates where they stand; those at or above the threshold and clear of base spans are added.

Defined results: null and empty texts have no spans; positions count code points, ends exclusive; added spans that overlap keep the one that
starts first, then the longest; repeated rows get equal results.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.llm.common import table, text_of

THRESHOLD = 0.5
TREES = 24
RATE = 0.3

# Kinds in order, then the generators (kind, pattern, cheap test that a text can match at all).
KINDS = ["email", "ip", "card", "phone", "secret", "iban", "national_id"]
BASE = {
    "email": (r"[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]+)++", "@"),
    "ip": (r"[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)", r"[0-9]\.[0-9]"),
    "card": (r"[0-9](?:[\x20-]?[0-9])++", r"[0-9][\x20-]?[0-9][\x20-]?[0-9][\x20-]?[0-9][\x20-]?[0-9][\x20-]?[0-9][\x20-]?[0-9][\x20-]?[0-9][\x20-]?[0-9][\x20-]?[0-9]"),
    "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", r"\+[0-9]"),
}
WIDER = [
    ("secret", r"(?i)\bAKIA[0-9A-Z]{16}\b", "(?i)AKIA"),
    ("secret", r"(?i)(?:token|secret|password|passwd|apikey|api_key|key)[\x20\t]*[=:][\x20\t]*[\"']?[A-Za-z0-9/+_-]{8,}+[\"']?", r"(?i)(?:token|secret|passw(?:or)?d|key)[\x20\t]*[=:]"),
    ("secret", r"(?i)\b[0-9a-f]{32,}+\b", r"(?i)[0-9a-f]{32}"),
    ("iban", r"\b[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?\b", r"[A-Z]{2}[0-9]{2}"),
    ("national_id", r"\b[0-9]{3}-[0-9]{2}-[0-9]{4}\b", r"[0-9]-[0-9]{2}-[0-9]"),
    ("phone", r"\(?\b[0-9]{3}\)?[\x20.-][0-9]{3}[\x20.-][0-9]{4}\b", r"[0-9][\x20.-][0-9]{3}[\x20.-][0-9]"),
    ("email", r"[A-Za-z0-9._-]++\x20?[\[(]at[\])]\x20?[A-Za-z0-9-]++(?:\x20?[\[(]dot[\])]\x20?|\.)[A-Za-z]{2,}+", r"[\[(]at[\])]"),
    ("ip", r"\b(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}\b", r"[0-9A-Fa-f]:[0-9A-Fa-f]"),
]
CONTEXT = r"(?i)(?:token|secret|passw|key|iban|account|ssn|social|tel|phone|call|mail|contact|card|visa|address|ip)[^a-z]{0,6}[a-z]{0,12}[^a-z]{0,6}$"

SPAN = "array<struct<start:int,kind:int,end:int>>"


def matches(text: Column, pattern: str, gate: str) -> Column:
    """array<struct<start, end, text>> of the leftmost non-overlapping matches; null where the gate excludes any."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.transform(F.split(text, pattern, -1), F.length)
    empty = F.array().cast("array<struct<start:int,end:int,hit:string>>")

    def add(state: Column, pair: Column) -> Column:
        start = state["at"] + pair["gap"]
        end = start + F.length(pair["hit"])
        return F.struct(end.alias("at"), F.concat(state["out"], F.array(F.struct(start.alias("start"), end.alias("end"), pair["hit"].alias("hit")))).alias("out"))

    pairs = F.filter(F.arrays_zip(gaps.alias("gap"), found.alias("hit")), lambda p: p["hit"].isNotNull())
    return F.when(text.rlike(gate), F.aggregate(pairs, F.struct(F.lit(0).alias("at"), empty.alias("out")), add, lambda s: s["out"])).otherwise(empty)


def digits(hit: Column) -> Column:
    return F.regexp_replace(hit, "[^0-9]", "")


def luhn(number: Column) -> Column:
    """Whether a string of digits passes the Luhn check."""
    n = F.length(number)

    def value(i: Column) -> Column:
        d = F.substr(number, n - i, F.lit(1)).cast("int")
        twice = d * 2
        return F.when(i % 2 == 0, d).when(twice > 9, twice - 9).otherwise(twice)

    return F.aggregate(F.sequence(F.lit(0), n - 1), F.lit(0), lambda total, i: total + value(i)) % 10 == 0


def valid(kind: str, hit: Column) -> Column:
    """The kind's own check of a base match."""
    if kind == "ip":
        short = F.transform(F.split(hit, r"\."), lambda p: F.regexp_replace(p, "^0+", ""))
        return F.forall(short, lambda p: (F.length(p) <= 3) & (F.when(F.length(p).between(1, 3), p.cast("int")).otherwise(F.lit(0)) <= 255))
    if kind == "card":
        number = digits(hit)
        return F.when(F.length(number).between(12, 19), luhn(number)).otherwise(F.lit(False))
    if kind == "phone":
        return F.length(digits(hit)).between(9, 15)
    return F.lit(True)


def base_spans(text: Column) -> Column:
    """The base spans by start, then kind."""

    def of(k: int, kind: str) -> Column:
        kept = F.filter(matches(text, *BASE[kind]), lambda m: valid(kind, m["hit"]))
        return F.transform(kept, lambda m: F.struct(m["start"].cast("int").alias("start"), F.lit(k).alias("kind"), m["end"].cast("int").alias("end")))

    return F.array_sort(F.concat(*[of(k, kind) for k, kind in enumerate(KINDS[:4])]))


# Features of a candidate, each with the number of its bins.
FEATURES = {"kind": len(KINDS), "size": 5, "share": 4, "marks": 3, "cases": 8, "context": 2, "assigned": 2}


def _features(kind: int, text: Column, m: Column) -> Column:
    hit = m["hit"]
    n = F.length(hit)
    share = F.length(digits(hit)) * 4 / (n + 1)
    before = F.substr(text, F.greatest(m["start"] - 23, F.lit(1)), F.least(m["start"], F.lit(24)))
    cases = hit.rlike("[a-z]").cast("int") + hit.rlike("[A-Z]").cast("int") * 2 + hit.rlike("[0-9]").cast("int") * 4
    return F.struct(
        F.lit(kind).alias("kind"),
        F.when(n < 10, 0).when(n < 14, 1).when(n < 18, 2).when(n < 26, 3).otherwise(4).alias("size"),
        F.least(share.cast("int"), F.lit(3)).alias("share"),
        F.least(F.length(F.regexp_replace(hit, "[A-Za-z0-9]", "")), F.lit(2)).alias("marks"),
        cases.alias("cases"),
        before.rlike(CONTEXT).cast("int").alias("context"),
        (hit.rlike("[=:]") | before.rlike(r"[=:\"'][\x20]?$")).cast("int").alias("assigned"),
    )


def _weak(kind: str, hit: Column) -> Column:
    """The weak label: whether a candidate passes the check of its kind's form."""
    if kind == "secret":
        return hit.rlike("(?i)^AKIA") | (hit.rlike("[=:]") & hit.rlike("[0-9]") & hit.rlike("[A-Za-z]"))
    if kind == "iban":
        return ~hit.rlike("^[A-Z]{2}[0-9]{2}[A-Z ]+$") & (F.length(digits(hit)) >= 8)
    if kind == "national_id":
        return ~hit.rlike("^(?:000|666|9)|-00-|-0000$")
    if kind == "phone":
        return ~hit.rlike("^[(]?[01]")
    return F.lit(True)


def candidates(text: Column) -> Column:
    """array<struct<start, kind, end, f, weak>>: what all generators propose, base kinds' failing matches too."""
    proposals = [(kind, pattern, gate, False) for kind, pattern, gate in WIDER] + [(kind, *BASE[kind], True) for kind in ("ip", "card", "phone")]

    def of(kind: str, pattern: str, gate: str, checked: bool) -> Column:
        k = KINDS.index(kind)

        def shaped(m: Column) -> Column:
            weak = valid(kind, m["hit"]) if checked else _weak(kind, m["hit"])
            return F.struct(m["start"].cast("int").alias("start"), F.lit(k).alias("kind"), m["end"].cast("int").alias("end"), _features(k, text, m).alias("f"), weak.alias("weak"))

        return F.transform(matches(text, pattern, gate), shaped)

    return F.concat(*[of(*p) for p in proposals])


class BoostedTrees:
    """Trees of depth two over binned features, fitted to a table of counts."""

    def __init__(self, trees: list, start: float, slope: float, offset: float):
        self.trees, self.start, self.slope, self.offset = trees, start, slope, offset

    def raw(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.start)
        for f, cut, low, high in self.trees:
            for side, (g, at, a, b) in ((x[:, f] <= cut, low), (x[:, f] > cut, high)):
                out[side] += np.where(x[side, g] <= at, a, b)
        return out

    def chance(self, f: Column) -> Column:
        """The calibrated chance as an expression over the feature struct."""
        names = list(FEATURES)

        def leaf(part: tuple) -> Column:
            g, at, a, b = part
            return F.when(f[names[g]] <= at, F.lit(float(a))).otherwise(F.lit(float(b)))

        total = reduce(lambda x, y: x + y, [F.when(f[names[i]] <= cut, leaf(low)).otherwise(leaf(high)) for i, cut, low, high in self.trees], F.lit(float(self.start)))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-(total * F.lit(float(self.slope)) + F.lit(float(self.offset)))))


def boost(x: np.ndarray, positive: np.ndarray, negative: np.ndarray, trees: int = TREES, rate: float = RATE) -> BoostedTrees:
    """Gradient boosting of the logistic loss, rows weighted by their counts; calibration by the same loss."""
    weight = positive + negative
    if not len(x) or not weight.sum():
        return BoostedTrees([], -4.0, 1.0, 0.0)
    share = (positive.sum() + 0.5) / (weight.sum() + 1.0)
    start = float(np.log(share / (1 - share)))
    raw, made = np.full(len(x), start), []

    def best(rows: np.ndarray, g: np.ndarray, h: np.ndarray) -> tuple:
        top = (-1.0, 0, 10**6, 0.0, 0.0)
        for f in range(x.shape[1]):
            for cut in np.unique(x[rows, f])[:-1] if len(rows) else []:
                low = rows[x[rows, f] <= cut]
                high = rows[x[rows, f] > cut]
                gl, hl, gh, hh = g[low].sum(), h[low].sum() + 1.0, g[high].sum(), h[high].sum() + 1.0
                gain = gl * gl / hl + gh * gh / hh
                if gain > top[0]:
                    top = (gain, f, int(cut), rate * gl / hl, rate * gh / hh)
        if top[0] < 0:
            step = rate * g[rows].sum() / (h[rows].sum() + 1.0) if len(rows) else 0.0
            return 0.0, (0, 10**6, step, step)
        return top[0], top[1:]

    every = np.arange(len(x))
    for _ in range(trees):
        p = 1 / (1 + np.exp(-raw))
        g, h = positive - weight * p, weight * np.maximum(p * (1 - p), 1e-6)
        top: tuple = (-1.0, None)
        for f in range(x.shape[1]):
            for cut in np.unique(x[:, f])[:-1]:
                a, low = best(every[x[:, f] <= cut], g, h)
                b, high = best(every[x[:, f] > cut], g, h)
                if a + b > top[0]:
                    top = (a + b, (f, int(cut), low, high))
        if top[1] is None:
            break
        made.append(top[1])
        raw = BoostedTrees(made, start, 1.0, 0.0).raw(x)
    slope, offset = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(slope * raw + offset, -30, 30)))
        g = positive - weight * p
        h = weight * np.maximum(p * (1 - p), 1e-6)
        grad = np.array([(g * raw).sum() - (slope - 1.0), g.sum() - offset])
        hess = np.array([[(h * raw * raw).sum() + 1.0, (h * raw).sum()], [(h * raw).sum(), h.sum() + 1.0]])
        move = np.clip(np.linalg.solve(hess, grad), -1, 1)
        slope, offset = slope + move[0], offset + move[1]
    return BoostedTrees(made, start, float(slope), float(offset))


def fit(df: DataFrame, text_col: str = "text") -> BoostedTrees:
    """Trees from the counts of all candidates of df; the table that reaches the driver is bounded by the bins."""
    seen = df.select(F.explode(candidates(text_of(text_col))).alias("c"))
    names = list(FEATURES)
    rows = seen.groupBy(*[F.col(f"c.f.{n}").alias(n) for n in names]).agg(F.sum(F.col("c.weak").cast("long")).alias("p"), F.sum((~F.col("c.weak")).cast("long")).alias("q")).collect()
    rows = sorted(rows, key=lambda r: tuple(r[n] for n in names))
    x = np.array([[r[n] for n in names] for r in rows], np.int64).reshape(-1, len(names))
    return boost(x, np.array([r["p"] for r in rows], float), np.array([r["q"] for r in rows], float))


def all_spans(text: Column, base: Column, model: BoostedTrees, threshold: float = THRESHOLD) -> Column:
    """Base spans and the added ones, by start, then kind."""
    chosen = F.filter(candidates(text), lambda c: (model.chance(c["f"]) >= threshold) & ~F.exists(base, lambda b: (b["start"] < c["end"]) & (c["start"] < b["end"])))
    ordered = F.array_sort(F.transform(chosen, lambda c: F.struct(c["start"].alias("start"), (-c["end"]).alias("back"), c["kind"].alias("kind"))))
    none = F.array().cast(SPAN)

    def take(state: Column, c: Column) -> Column:
        fits = c["start"] >= state["at"]
        span = F.struct(c["start"].alias("start"), c["kind"].alias("kind"), (-c["back"]).alias("end"))
        return F.when(fits, F.struct((-c["back"]).alias("at"), F.concat(state["out"], F.array(span)).alias("out"))).otherwise(state)

    added = F.aggregate(ordered, F.struct(F.lit(0).alias("at"), none.alias("out")), take, lambda s: s["out"])
    return F.array_sort(F.concat(base, added))


def listed(spans: Column) -> Column:
    """kind:start:end of each span, comma-joined."""
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def find(df: DataFrame, text_col: str = "text", model: BoostedTrees | None = None) -> DataFrame:
    """df with columns base and spans, arrays of (start, kind, end)."""
    model = model or fit(df, text_col)
    with_base = df.withColumn("base", base_spans(text_of(text_col)))
    return with_base.withColumn("spans", all_spans(text_of(text_col), F.col("base"), model))


def redact(df: DataFrame, text_col: str = "text", model: BoostedTrees | None = None) -> DataFrame:
    """df with every span in the text replaced by its kind in angle brackets; null texts stay null."""
    columns = df.columns
    text = text_of(text_col)
    marked = find(df.withColumnsRenamed({c: f"_own_{c}" for c in ("base", "spans") if c in columns and c != text_col}), text_col, model)
    names = F.array(*[F.lit(f"<{k.upper()}>") for k in KINDS])

    def step(state: Column, s: Column) -> Column:
        gap = F.substr(text, state["at"] + 1, F.greatest(s["start"] - state["at"], F.lit(0)))
        tag = F.when(s["start"] >= state["at"], F.get(names, s["kind"])).otherwise(F.lit(""))
        return F.when(s["end"] <= state["at"], state).otherwise(F.struct(s["end"].alias("at"), F.concat(state["out"], gap, tag).alias("out")))

    clean = F.aggregate("spans", F.struct(F.lit(0).alias("at"), F.lit("").alias("out")), step, lambda s: F.concat(s["out"], F.substr(text, s["at"] + 1, F.length(text))))
    out = marked.withColumn(text_col, F.when(F.size("spans") > 0, clean).otherwise(F.col(text_col)))
    return out.drop("base", "spans").withColumnsRenamed({f"_own_{c}": c for c in ("base", "spans") if c in columns}).select(columns)


def op4_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spans of every document."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    found = find(docs)
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{KINDS[k]}")
    return found.select("doc_id", *[count(k) for k in range(4)], F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"))

