"""Document fingerprints: invertible Bloom lookup sketches of paragraph digests.

A text is cut into paragraphs at line feeds; a paragraph is cut again at spaces that its own letters choose, so that a local
edit changes few pieces.  Every piece becomes a 64-bit digest (the n-th repeat of a piece gets a digest of its own).  A sketch
holds three subtables of cells with a count, a sum of digests and a sum of check values, all modulo a power of two.
Subtracting two sketches leaves the digests that differ; peeling cells that hold a single digest recovers them.  When peeling
gets stuck, both sketches are built again with eight times the cells until it succeeds.

Defined results: null is the empty text, which has no pieces; two texts without pieces are alike to degree 1; equal texts have
equal fingerprints; row order never matters.
"""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from minweave.llm.common import table, text_of

TABLES = 3
BASE_CELLS = 8  # cells of each subtable in the stored fingerprint
CUT = 5  # one space in about so many ends a piece, in texts of every length
GROWTH = 8  # times the cells after each failure
SHIFT = 21  # bits between the parts of a digest that choose its cells
LOW = 2**64 - 1
SPREAD = 0x9E3779B97F4A7C15


def pieces(text: str) -> list[bytes]:
    """Paragraph pieces: cut after each line feed and at spaces whose three bytes before are chosen by a residue."""
    data = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    if not len(data):
        return []
    before = np.zeros(len(data), np.uint16)
    before[3:] = data[:-3] * np.uint16(251) + data[1:-2] * np.uint16(31) + data[2:-1] * np.uint16(7)
    cut = (data == 10) | ((data == 32) & (before % CUT == 0))
    ends = np.flatnonzero(cut) + 1
    raw, out, at = data.tobytes(), [], 0
    for end in ends.tolist():
        out.append(raw[at:end])
        at = end
    if at < len(raw):
        out.append(raw[at:])
    return out


def digests(text: str) -> list[int]:
    """A 64-bit digest for every piece, repeats told apart by their number."""
    seen: dict[bytes, int] = {}
    out = []
    for piece in pieces(text):
        number = seen.get(piece, 0)
        seen[piece] = number + 1
        out.append(xxhash.xxh64_intdigest(piece, number))
    return out


def packed(key: int) -> int:
    """What a digest adds to a cell: a count, the digest and its check value side by side in one integer."""
    return 1 << 128 | key << 64 | (key ^ key >> 23) * SPREAD & LOW


def sketch(entries: list[tuple[int, int]], cells: int) -> list[int]:
    """Cells of all subtables for (digest, packed digest) entries; cells is a power of two."""
    out, mask, second, third = [0] * (TABLES * cells), cells - 1, cells, 2 * cells
    for key, value in entries:
        out[key & mask] += value
        out[second + (key >> SHIFT & mask)] += value
        out[third + (key >> 2 * SHIFT & mask)] += value
    return out


def peel(left: list[int], right: list[int]) -> tuple[list[int], list[int]] | None:
    """Digests only in the left and only in the right sketch, or None where peeling gets stuck."""
    rest = [x - y for x, y in zip(left, right, strict=True)]
    cells = len(rest) // TABLES
    mask, most = cells - 1, 4 * len(rest)
    only: tuple[list[int], list[int]] = ([], [])
    todo = [i for i, x in enumerate(rest) if x]
    open_cells = len(todo)
    while todo:
        value = rest[todo.pop()]
        if not value:
            continue
        size = abs(value)
        if size >> 128 != 1:
            continue
        key = size >> 64 & LOW
        if packed(key) != size:
            continue
        only[value < 0].append(key)
        most -= 1
        if most < 0:
            return None
        for j in (key & mask, cells + (key >> SHIFT & mask), 2 * cells + (key >> 2 * SHIFT & mask)):
            was = rest[j]
            now = was - value
            rest[j] = now
            open_cells += (now != 0) - (was != 0)
            todo.append(j)
    return None if open_cells else only


class Version:
    """The digests of a text and its sketches, each size built once."""

    def __init__(self, text: str):
        self.text, self._built = text, {}
        self.entries = [(key, packed(key)) for key in digests(text)]

    def __len__(self) -> int:
        return len(self.entries)

    def sketch(self, cells: int) -> list[int]:
        if cells not in self._built:
            self._built[cells] = sketch(self.entries, cells)
        return self._built[cells]


def difference(a: Version, b: Version, cells: int = BASE_CELLS) -> tuple[list[int], list[int], int]:
    """Digests only in a, only in b, and the size at which peeling succeeded; larger sketches after each failure."""
    while True:
        got = peel(a.sketch(cells), b.sketch(cells))
        if got is not None:
            return *got, cells
        cells *= GROWTH


def likeness(a: Version, b: Version) -> float:
    """1 minus the share of digests that differ between two texts, from their sketches."""
    if not len(a) + len(b):
        return 1.0
    only_a, only_b, _ = difference(a, b)
    return 1.0 - (len(only_a) + len(only_b)) / (len(a) + len(b))


def fingerprint(version: Version) -> str:
    """The base sketch as text: number of pieces, then the cells in hexadecimal."""
    return f"{len(version)}:" + "".join([f"{cell % (1 << 144):036x}" for cell in version.sketch(BASE_CELLS)])


def edited(text: str, following: str) -> str:
    """The last half of the code points replaced by the first as many of the following text."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def with_following(df: DataFrame, id_col: str, text_col: str, blocks: int | None = None) -> DataFrame:
    """(doc_id, text, following): each row beside the text of the next id, the first after the last.

    Rows go to blocks of consecutive ids bounded by quantiles, and the first row of each block also goes to the block
    before, so no window spans more than a block and texts are shuffled once.  Null ids come first; ties are ordered by text.
    """
    spark = df.sparkSession
    rows = df.select(F.col(id_col).cast("long").alias("doc_id"), text_of(text_col).alias("text"))
    blocks = blocks or max(4, int(spark.conf.get("spark.sql.shuffle.partitions")))
    shares = [i / blocks for i in range(1, blocks)]
    got = rows.agg(F.percentile_approx("doc_id", shares, F.lit(20_000)).alias("q")).first()["q"] or []
    bounds = sorted(set(got))
    block = F.coalesce(F.size(F.filter(F.array(*[F.lit(b).cast("long") for b in bounds]), lambda b: b <= F.col("doc_id"))), F.lit(0)) if bounds else F.lit(0)
    placed = rows.withColumn("block", F.when(F.col("doc_id").isNull(), 0).otherwise(block))
    # first id and text key of each block: one small row per block
    heads = placed.groupBy("block").agg(F.min(F.struct(F.coalesce("doc_id", F.lit(-(2**63))), F.xxhash64("text"))).alias("head")).collect()
    order = sorted(r["block"] for r in heads)
    before = {b: order[i - 1] for i, b in enumerate(order)}
    head = {r["block"]: tuple(r["head"]) for r in heads}
    table_of = F.create_map(*[F.lit(x) for b in order for x in (b, before[b])]) if order else None
    if table_of is None:
        return rows.withColumn("following", F.lit(""))
    is_head = F.array_contains(F.array(*[F.struct(F.lit(b).alias("b"), F.lit(head[b][0]).cast("long").alias("i"), F.lit(head[b][1]).cast("long").alias("h")) for b in order]), F.struct(F.col("block").alias("b"), F.coalesce("doc_id", F.lit(-(2**63))).alias("i"), F.xxhash64("text").alias("h")))
    sent = placed.withColumn("to", F.explode(F.when(is_head, F.array(F.struct(F.col("block").alias("at"), F.lit(0).alias("guest")), F.struct(F.element_at(table_of, F.col("block")).alias("at"), F.lit(1).alias("guest")))).otherwise(F.array(F.struct(F.col("block").alias("at"), F.lit(0).alias("guest"))))))
    window = Window.partitionBy("to.at").orderBy(F.col("to.guest"), F.col("doc_id").asc_nulls_first(), F.xxhash64("text"))
    return sent.withColumn("following", F.coalesce(F.lead("text").over(window), F.lit(""))).filter("to.guest = 0").select("doc_id", "text", "following")


OUT = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, pieces_only_here long, pieces_only_edited long"


def compare_versions(df: DataFrame) -> DataFrame:
    """Fingerprints of each text, its edited version and the next text, and what peeling finds between them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in OUT.split(", ")]
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64(), pa.int64(), pa.int64()]
        ahead: Version | None = None
        for batch in batches:
            rows = []
            for doc_id, text, following in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                own = ahead if ahead and ahead.text == text else Version(text)
                changed, ahead = Version(edited(text, following)), Version(following)
                here, there, _ = difference(own, changed)
                near = 1.0 - (len(here) + len(there)) / (len(own) + len(changed)) if len(own) + len(changed) else 1.0
                rows.append((doc_id, len(text), hashlib.sha256(changed.text.encode("utf-8", "surrogatepass")).hexdigest(), fingerprint(own), fingerprint(changed), near, likeness(own, ahead), len(here), len(there)))
            columns = list(zip(*rows, strict=True)) or [[]] * len(names)
            yield pa.record_batch([pa.array(list(c), k) for c, k in zip(columns, kinds, strict=True)], names=names)

    return df.mapInArrow(run, OUT)


def op2_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every text of documents against its edited version and the next document."""
    return compare_versions(with_following(table(spark, sf_dir, "documents"), "doc_id", "text"))
