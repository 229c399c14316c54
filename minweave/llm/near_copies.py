"""Groups of near copies: texts whose sets of five-word shingles have Jaccard similarity 0.8 or more.

Candidates are texts that agree on all registers of one of ``BANDS`` bands of a MinHash sketch; every link is verified on the
exact sets of 64-bit shingle hashes, so no pair below 0.8 enters.  A pair at 0.8 shares no band with chance
(1 - 0.8**ROWS)**BANDS, below 5e-8; pairs of more likeness are missed more rarely still.

Texts of equal sets are collapsed first.  In each band key, all members are compared with the smallest one, so that pairs grow with
members; keys whose members then lie in one component are done, since links inside a component change nothing.  In the
others every pair across components is compared: as rows where a key has up to ``PAIRS_UP_TO`` members, else in blocks that skip what is
already connected.

Defined results: null is the empty text; all texts without words are one group; a text of fewer words than a shingle is one shingle;
rows of one id count once each and share the smallest id of what they reach.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minweave.llm.common import materialize, text_of
from minweave.llm.components import components
from minweave.llm.line_dedup import bit_table, has_bit

WORDS = 5
BANDS = 32
ROWS = 4
PAIRS_UP_TO = 48
BLOCK = 256
PIECE = 1 << 10  # shingles whose registers are computed at once
SLICE = 256  # rows whose texts or sets a worker holds as Python objects at once
SEED = 42

_draw = np.random.default_rng(SEED)
_FACTORS = _draw.integers(0, 2**63, BANDS * ROWS).astype(np.uint64) * np.uint64(2) + np.uint64(1)
_SHIFTS = _draw.integers(0, 2**63, BANDS * ROWS).astype(np.uint64)
_MIX = _draw.integers(0, 2**63, (BANDS, ROWS)).astype(np.uint64) * np.uint64(2) + np.uint64(1)


def shingles(text: str, words: int = WORDS) -> np.ndarray:
    """Distinct shingle hashes in order; A-Z count as a-z, only ASCII white space parts words."""
    tokens = text.encode("utf-8", "surrogatepass").lower().split()
    if not tokens:
        return np.empty(0, np.uint64)
    joined = map(b" ".join, zip(*[tokens[i:] for i in range(words)], strict=False)) if len(tokens) >= words else iter([b" ".join(tokens)])
    digest = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((digest(s, SEED) for s in joined), np.uint64))


def band_keys(hashes: np.ndarray) -> np.ndarray:
    """One key for each band of registers; none for an empty set."""
    if not len(hashes):
        return np.empty(0, np.int64)
    least = np.full(BANDS * ROWS, 2**64 - 1, np.uint64)
    for at in range(0, len(hashes), PIECE):
        least = np.minimum(least, (hashes[at : at + PIECE, None] * _FACTORS + _SHIFTS).min(axis=0))
    mixed = ((least ^ least >> np.uint64(29)).reshape(BANDS, ROWS) * _MIX).sum(axis=1, dtype=np.uint64)
    return mixed.view(np.int64)


def similar(shared, a, b):
    """Whether sets of sizes a and b with so many shared members have Jaccard similarity 0.8 or more, in whole numbers."""
    return 9 * shared >= 4 * (a + b)


def _sliced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, SLICE):
            yield batch.slice(at, SLICE)


def _rows(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, text_key, sig, n, keys) of each row; sig stands for the set of shingles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _sliced(batches):
            sigs, sizes, keys = [], [], []
            for x in batch.column(2):
                own = shingles(x.as_py())
                sigs.append(xxhash.xxh64_intdigest(own.tobytes(), SEED))
                sizes.append(len(own))
                keys.append(band_keys(own))
            columns = [pa.array(np.array(sigs, np.uint64).view(np.int64)), pa.array(sizes, pa.int64()), pa.array(keys, pa.list_(pa.int64()))]
            yield pa.record_batch([batch.column(0), batch.column(1), *columns], names=["doc_id", "text_key", "sig", "n", "keys"])

    text = text_of(text_col)
    return df.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("text_key"), text.alias("text")).mapInArrow(run, "doc_id long, text_key long, sig long, n long, keys array<long>")


def _sets(df: DataFrame, text_col: str, distinct: DataFrame, wanted: DataFrame) -> DataFrame:
    """(sig, members) for the wanted signatures: a second scan of the texts, thinned by a bit table before the join."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _sliced(batches):
            members = pa.array([shingles(x.as_py()).tobytes() for x in batch.column(1)], pa.binary())
            yield pa.record_batch([batch.column(0), members], names=["sig", "members"])

    keys = materialize(distinct.join(wanted, "sig", "left_semi").select("sig", "text_key"))
    text = text_of(text_col)
    texts = df.select(F.xxhash64(text).alias("text_key"), text.alias("text")).filter(has_bit(bit_table(keys, "text_key"), "text_key"))
    one = texts.join(keys, "text_key").groupBy("sig").agg(F.min("text").alias("text"))
    return materialize(one.mapInArrow(run, "sig long, members binary"))


def _verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) whose sets are similar."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for p, q in zip(batch.column(2), batch.column(3), strict=True):
                x, y = np.frombuffer(p.as_buffer(), np.uint64), np.frombuffer(q.as_buffer(), np.uint64)
                keep.append(bool(similar(len(np.intersect1d(x, y, True)), len(x), len(y))))
            yield pa.record_batch(batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_())).columns, names=["a", "b"])

    joined = pairs.join(sets.select(F.col("sig").alias("a"), F.col("members").alias("x")), "a").join(sets.select(F.col("sig").alias("b"), F.col("members").alias("y")), "b")
    return joined.select("a", "b", "x", "y").mapInArrow(run, "a long, b long")


def compare_blocks(group: pd.DataFrame) -> pd.DataFrame:
    """Links between members of two blocks (or inside one) that no component joins yet."""
    sets = [np.frombuffer(x, np.uint64) for x in group["members"]]
    sizes, sigs = np.array([len(s) for s in sets]), group["sig"].to_numpy(np.int64)
    labels = np.unique(group["component"].to_numpy(np.int64), return_inverse=True)[1]
    second = group["second"].to_numpy(bool)
    same = group["x"].iloc[0] == group["y"].iloc[0]
    right = np.arange(len(sets)) if same else np.flatnonzero(second)
    out = []
    for i in range(len(sets)) if same else np.flatnonzero(~second).tolist():
        to = right[(labels[right] != labels[i]) & (5 * np.minimum(sizes[right], sizes[i]) >= 4 * np.maximum(sizes[right], sizes[i]))]
        if same:
            to = to[to > i]
        if not len(to):
            continue
        hits = np.isin(np.concatenate([sets[j] for j in to]), sets[i], assume_unique=False)
        shared = np.add.reduceat(hits.astype(np.int64), np.concatenate([[0], np.cumsum(sizes[to])[:-1]]))
        for j in to[similar(shared, sizes[i], sizes[to])].tolist():
            if labels[i] != labels[j]:
                labels[labels == labels[j]] = labels[i]
                out.append((min(sigs[i], sigs[j]), max(sigs[i], sigs[j])))
    pairs = np.array(out, np.int64).reshape(-1, 2)
    return pd.DataFrame({"a": pairs[:, 0], "b": pairs[:, 1]})


def links(df: DataFrame, text_col: str, distinct: DataFrame) -> DataFrame:
    """(a, b) signatures: verified links, enough of them to connect all that are connected."""
    near = "5 * least(n_a, n_b) >= 4 * greatest(n_a, n_b)"
    keyed = distinct.select("sig", "n", F.explode("keys").alias("key"))
    met = keyed.groupBy("key").agg(F.count("*").alias("held"), F.min("sig").alias("hub"), F.min_by("n", "sig").alias("n_a")).filter("held > 1")
    members = materialize(keyed.join(met, "key"))
    first = materialize(members.filter("sig <> hub").select(F.col("hub").alias("a"), F.col("sig").alias("b"), "n_a", F.col("n").alias("n_b")).filter(near).select("a", "b").distinct())
    # keys of three members and more may hold pairs beside those with the hub
    larger = members.filter("held > 2")
    ends = first.select(F.col("a").alias("sig")).unionByName(first.select(F.col("b").alias("sig"))).unionByName(larger.select("sig")).distinct()
    sets = _sets(df, text_col, distinct, ends)
    found = materialize(_verified(first, sets))
    joined = components(found.select(F.col("a").alias("u"), F.col("b").alias("v")))
    told = larger.join(joined.withColumnsRenamed({"node": "sig"}), "sig", "left").withColumn("component", F.coalesce("component", "sig"))
    told = materialize(told.select("key", "sig", "n", "held", "hub", "component"))
    split = told.groupBy("key").agg(F.min("component").alias("low"), F.max("component").alias("high")).filter("low < high").select("key")
    open_ = materialize(told.join(split, "key"))
    some = open_.filter(F.col("held") <= PAIRS_UP_TO).filter("sig <> hub")
    left = some.select("key", F.col("sig").alias("a"), F.col("n").alias("n_a"), F.col("component").alias("c_a"))
    right = some.select("key", F.col("sig").alias("b"), F.col("n").alias("n_b"), F.col("component").alias("c_b"))
    rest = _verified(left.join(right, "key").filter("a < b and c_a <> c_b").filter(near).select("a", "b").distinct(), sets)
    many = open_.filter(F.col("held") > PAIRS_UP_TO)
    blocks = F.ceil(F.col("held") / F.lit(BLOCK)).cast("int")
    dealt = many.withColumn("own", F.pmod(F.xxhash64("sig"), blocks).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
    dealt = dealt.select("key", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), (F.col("own") > F.col("other")).alias("second"), "sig", "component")
    hot = dealt.join(sets, "sig").groupBy("key", "x", "y").applyInPandas(compare_blocks, "a long, b long")
    return found.unionByName(rest).unionByName(hot).distinct()


def near_copies(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, component_id): one row per row of df; the component is the smallest id reachable over links."""
    rows = materialize(_rows(df, id_col, text_col))
    distinct = materialize(rows.groupBy("sig").agg(F.min("doc_id").alias("node"), F.min("text_key").alias("text_key"), F.first("n").alias("n"), F.first("keys").alias("keys")))
    groups = components(links(df, text_col, distinct).select(F.col("a").alias("u"), F.col("b").alias("v"))).withColumnsRenamed({"node": "sig"})
    placed = distinct.select("sig", "node").join(groups, "sig", "left").withColumn("component", F.coalesce("component", "sig"))
    least = placed.groupBy("component").agg(F.min("node").alias("component_id"))
    owner = placed.join(least, "component").select("sig", "component_id")
    return rows.select("doc_id", "sig").join(owner, "sig").select("doc_id", "component_id")


def similar_pairs(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(a, b) with a < b: every pair of ids whose sets are similar, not only enough of them to connect a group."""
    rows = materialize(_rows(df, id_col, text_col))
    distinct = materialize(rows.groupBy("sig").agg(F.min("text_key").alias("text_key"), F.first("n").alias("n"), F.first("keys").alias("keys")))
    keyed = distinct.select("sig", "n", F.explode("keys").alias("key"))
    left, right = (keyed.select("key", F.col("sig").alias(x), F.col("n").alias(f"n_{x}")) for x in "ab")
    met = materialize(left.join(right, "key").filter("a < b and 5 * least(n_a, n_b) >= 4 * greatest(n_a, n_b)").select("a", "b").distinct())
    ends = met.select(F.col("a").alias("sig")).unionByName(met.select(F.col("b").alias("sig"))).distinct()
    found = _verified(met, _sets(df, text_col, distinct, ends))
    own = distinct.select(F.col("sig").alias("a"), F.col("sig").alias("b"))
    ids = rows.select("sig", "doc_id").distinct()
    named = found.unionByName(own).join(ids.select(F.col("sig").alias("a"), F.col("doc_id").alias("u")), "a").join(ids.select(F.col("sig").alias("b"), F.col("doc_id").alias("v")), "b")
    return named.filter("u <> v").select(F.least("u", "v").alias("a"), F.greatest("u", "v").alias("b")).distinct()
