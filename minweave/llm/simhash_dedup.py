"""SimHash near-duplicates found with deletion-variant signatures.

Two 64-bit fingerprints within 3 bits, cut into two segments, have a segment that differs by at most one bit.  So each
fingerprint is indexed under every segment with one bit struck out (and which bit): equal keys are all candidates there are,
found by an equality join, and each is verified on the whole fingerprints.  The same holds for ``2 * segments - 1`` bits.

Equal fingerprints are collapsed first, so copies never meet each other.  A key held by two fingerprints gives one pair; one
held by up to ``PAIRS_UP_TO`` joins with itself.  The members of a larger key are parted further: fingerprints within 3 bits agree on one of
four chunks of the bits outside the key's segment, so each member goes to four smaller groups, one for each chunk's value, and rows grow
with members.  Groups that are still large (members agree on the segment and a chunk) are dealt into blocks of ``BLOCK``; pairs of blocks
are compared as arrays, and each comparison returns a spanning forest of its links; only there does a member go to n / BLOCK places.

Defined results: null is the empty text; a text without words has fingerprint zero and links like any other; a text with
fewer words than a shingle is one shingle; rows of one id count once each and share the smallest id of what they reach.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.llm.common import materialize, table, text_of
from minweave.llm.components import components

BITS = 64
SEED = 42
PAIRS_UP_TO = 48
BLOCK = 1024
PIECE = 1 << 18  # shingles whose bits are counted at once


def fingerprint(text: str, words: int = 3) -> int:
    """Majority of the bits of the shingles' XXH64; A-Z count as a-z, only ASCII white space parts words."""
    tokens = text.encode("utf-8", "surrogatepass").lower().split()
    if not tokens:
        return 0
    n = max(1, len(tokens) - words + 1)
    shingles = map(b" ".join, zip(*[tokens[i:] for i in range(words)], strict=False)) if len(tokens) >= words else iter([b" ".join(tokens)])
    ones = np.zeros(BITS, np.int64)
    digest = xxhash.xxh64_intdigest
    for at in range(0, n, PIECE):
        size = min(PIECE, n - at)
        hashes = np.fromiter((digest(next(shingles), SEED) for _ in range(size)), np.uint64, size)
        ones += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(ones * 2 > n, bitorder="little").tobytes(), "little")


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 3) -> DataFrame:
    """(doc_id, fp): the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = np.array([fingerprint(x, words) for x in batch.column(1).to_pylist()], np.uint64)
            yield pa.record_batch([batch.column(0), pa.array(got.view(np.int64))], names=["doc_id", "fp"])

    return df.select(F.col(id_col).cast("long").alias("doc_id"), text_of(text_col).alias("text")).mapInArrow(run, "doc_id long, fp long")


def variant_keys(fp: Column, segments: int) -> Column:
    """All one-wildcard segment variants of a fingerprint, as an array of long keys."""
    width = BITS // segments
    low = (1 << width) - 1
    out = []
    for s in range(segments):
        part = F.shiftrightunsigned(fp, s * width).bitwiseAND(F.lit(low))
        for bit in range(width):
            kept = part.bitwiseAND(F.lit(low & ~(1 << bit)))
            out.append(kept.bitwiseOR(F.lit(s * width + bit).cast("long") * F.lit(1 << width)) if width + 7 < BITS else F.xxhash64(kept, F.lit(s * width + bit)))
    return F.array(*out)


def _forest(found: np.ndarray, left: np.ndarray, right: np.ndarray) -> list[tuple[int, int]]:
    """A spanning forest of the links (index pairs) between two arrays of fingerprints."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        while parent.setdefault(x, x) != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    out = []
    for i, j in found.tolist():
        a, b = int(left[i]), int(right[j])
        x, y = root(a), root(b)
        if x != y:
            parent[max(x, y)] = min(x, y)
            out.append((a, b))
    return out


def chunk_masks(segments: int, bits: int) -> list[list[int]]:
    """For each segment, masks (signed) of bits + 1 chunks of the bits outside it; fingerprints within so many bits agree on one."""
    width = BITS // segments
    out = []
    for s in range(segments):
        outside = [b for b in range(BITS) if not s * width <= b < (s + 1) * width]
        masks = [sum(1 << b for b in outside[c :: bits + 1]) for c in range(bits + 1)]
        out.append([m - (1 << BITS) if m >> BITS - 1 else m for m in masks])
    return out


def links(distinct: DataFrame, bits: int = 3, segments: int = 2) -> DataFrame:
    """(a, b) signed fingerprints a < b: links within ``bits``, enough of them to connect all that are connected."""
    if bits > 2 * segments - 1 or BITS % segments:
        raise ValueError("a segment could differ by more than one bit")
    keyed = distinct.select("fp", F.explode(variant_keys(F.col("fp"), segments)).alias("key"))
    met = materialize(keyed.groupBy("key").agg(F.count("*").alias("n"), F.min("fp").alias("a"), F.max("fp").alias("b")).filter("n > 1"))
    near = F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= bits
    twos = met.filter("n = 2").filter(near).select("a", "b")
    members = materialize(keyed.join(met.filter("n > 2").select("key", "n"), "key"))

    def joined(rows: DataFrame, on: list[str]) -> DataFrame:
        return rows.select(*on, F.col("fp").alias("a")).join(rows.select(*on, F.col("fp").alias("b")), on).filter("a < b").filter(near).select("a", "b")

    mid = joined(members.filter(F.col("n") <= PAIRS_UP_TO), ["key"])
    # whichever segment the key is of, chunks are cut outside it: which one is told by the member's own variants
    segment = F.floor((F.array_position(variant_keys(F.col("fp"), segments), F.col("key")) - 1) / F.lit(BITS // segments)).cast("int")
    masks = F.array(*[F.array(*[F.lit(m).cast("long") for m in row]) for row in chunk_masks(segments, bits)])
    chunks = F.transform(F.get(masks, segment), lambda m, c: F.struct(c.alias("chunk"), F.col("fp").bitwiseAND(m).alias("value")))
    parted = members.filter(F.col("n") > PAIRS_UP_TO).select("key", "fp", F.explode(chunks).alias("c")).select("key", "fp", "c.*")
    groups = ["key", "chunk", "value"]
    sizes = parted.groupBy(*groups).agg(F.count("*").alias("n")).filter("n > 1")
    small = materialize(parted.join(sizes, groups))
    fine = joined(small.filter(F.col("n") <= PAIRS_UP_TO), groups)
    blocks = F.ceil(F.col("n") / F.lit(BLOCK)).cast("int")
    own = F.pmod(F.xxhash64("fp"), blocks).cast("int")
    dealt = small.filter(F.col("n") > PAIRS_UP_TO).withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
    dealt = dealt.select(*groups, F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), (F.col("own") > F.col("other")).alias("second"), "fp")

    def compare(group: pd.DataFrame) -> pd.DataFrame:
        fps = group["fp"].to_numpy(np.int64).view(np.uint64)
        same = group["x"].iloc[0] == group["y"].iloc[0]
        second = group["second"].to_numpy(bool)
        left, right = (fps, fps) if same else (fps[~second], fps[second])
        found = np.argwhere(np.bitwise_count(left[:, None] ^ right[None, :]) <= bits)
        pairs = np.array(_forest(found, left.view(np.int64), right.view(np.int64)), np.int64).reshape(-1, 2)
        return pd.DataFrame({"a": pairs.min(axis=1) if len(pairs) else pairs[:, 0], "b": pairs.max(axis=1) if len(pairs) else pairs[:, 1]})

    hot = dealt.groupBy(*groups, "x", "y").applyInPandas(compare, "a long, b long")
    return twos.unionByName(mid).unionByName(fine).unionByName(hot).distinct()


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 3, bits: int = 3, segments: int = 2) -> DataFrame:
    """(doc_id, fp, component_id): one row per row of df; the component is the smallest id reachable over links."""
    rows = materialize(fingerprints(df, id_col, text_col, words))
    distinct = materialize(rows.groupBy("fp").agg(F.min("doc_id").alias("node")))
    pairs = links(distinct.select("fp"), bits, segments)
    named = pairs.join(distinct.select(F.col("fp").alias("a"), F.col("node").alias("u")), "a").join(distinct.select(F.col("fp").alias("b"), F.col("node").alias("v")), "b").select("u", "v")
    groups = components(named)
    owner = distinct.join(groups, "node", "left").select("fp", F.coalesce("component", "node").alias("component_id"))
    return rows.join(owner, "fp").select("doc_id", "fp", "component_id")


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document."""
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
