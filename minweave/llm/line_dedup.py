"""Line dedup by a deletion-neighbourhood join, in DataFrame expressions only.

A line is its text without blanks at its ends; its words stand between single spaces.  Two lines are near when one word was put in, left out or replaced (an
edit distance of one over words).  Lines emit hashed keys: themselves, and themselves without each one of their words.  Lines with
equal keys are joined, the edit distance is verified on the words, and the earliest line, by (doc_id, line number), stays.

Variants of whole lines are many, so they are emitted in two steps that lose no pair.  One edit leaves the first or the last half
of a line as it was.  So first each line emits the keys of its halves, as the shorter and as the longer of a pair (``half_keys``).  Only
lines that share such a key with another line then emit the deletion variants of the other half, tied to the half's key.

Variants that name the position pair lines of equal length; variants that do not pair a line with those one word longer.  In both, all
members of a key are compared with its earliest line only, so no pairs within a group are emitted.

A line is dropped when an earlier line equals it, or is near it and both have at least ``LEAST`` words.  Kept or dropped, every line counts as an earlier one.

Texts are shuffled once, to be rebuilt.  Words of the lines that share a half's key are fetched by a second scan.  Bit tables of
bounded size (``FILTER_BITS``) thin rows before each of these joins; where a table is full, more rows reach the join and nothing else changes.

Defined results: lines are parted by line feeds; blank lines are always kept; null text stays null; rows of equal id and text are one row
and get equal results; a text of which all lines go is empty.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.llm.common import materialize, table

LEAST = 8
FILTER_BITS = 1 << 20


def words_of(line: Column) -> Column:
    return F.split(line, " ")


def numbered_lines(docs: DataFrame) -> DataFrame:
    """(doc_id, text_key, line_no, line, ha, hb) for lines that are not blank; ha and hb identify the line's text."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_key"), F.posexplode(F.split("text", "\n", -1)).alias("line_no", "raw"))
    lines = rows.select("doc_id", "text_key", "line_no", F.btrim("raw", F.lit(" \t\r")).alias("line")).filter("line <> ''")
    return lines.select("*", F.xxhash64("line").alias("ha"), F.hash("line", F.lit(17)).alias("hb"))


def half_keys(words: Column) -> Column:
    """array<long>: keys of (first half, last half) as the shorter line of a pair, then as the longer one.

    The cut and the key are those of the shorter line's length, so that both lines of a pair make the same key.
    """
    n = F.size(words)

    def keys(length: Column) -> list[Column]:
        cut = F.floor(length / F.lit(2)).cast("int")
        tail = length - cut
        return [F.xxhash64(F.slice(words, F.lit(1), cut), length, F.lit("first")), F.xxhash64(F.slice(words, n - tail + 1, tail), length, F.lit("last"))]

    return F.when(n >= LEAST, F.array(*keys(n), *keys(n - 1)))


def distinct_lines(docs: DataFrame) -> DataFrame:
    """(ha, hb, first, keys): each distinct line, its earliest place and the keys of its halves; no text is moved."""
    lines = numbered_lines(docs).select("ha", "hb", F.struct(F.col("doc_id").isNotNull().alias("known"), "doc_id", "line_no", "text_key").alias("place"), words_of(F.col("line")).alias("words"))
    keyed = lines.select("ha", "hb", "place", half_keys(F.col("words")).alias("keys"))
    return keyed.groupBy("ha", "hb").agg(F.min("place").alias("first"), F.first("keys").alias("keys"))


def bit_table(keys: DataFrame, column: str) -> Column:
    """A bounded bit table of the keys as a literal array of longs, from at most FILTER_BITS / 64 rows."""
    at = F.col(column).bitwiseAND(F.lit(FILTER_BITS - 1))
    rows = keys.select(F.shiftrightunsigned(at, 6).cast("int").alias("i"), F.expr(f"shiftleft(1L, cast({column} & 63 as int))").alias("bit")).groupBy("i").agg(F.bit_or("bit").alias("bits")).collect()
    cells = [0] * (FILTER_BITS // 64)
    for r in rows:
        cells[r["i"]] = r["bits"]
    return F.split(F.lit(",".join(map(str, cells))), ",").cast("array<bigint>")


def has_bit(cells: Column, column: str) -> Column:
    at = F.col(column).bitwiseAND(F.lit(FILTER_BITS - 1))
    word = F.get(cells, F.shiftrightunsigned(at, 6).cast("int"))
    return word.bitwiseAND(F.expr(f"shiftleft(1L, cast({column} & 63 as int))")) != 0


def outside(words: Column, which: Column) -> Column:
    """The half of a line that its key does not cover."""
    n = F.size(words)
    length = F.when(which < 2, n).otherwise(n - 1)
    cut = F.floor(length / F.lit(2)).cast("int")
    return F.when(which % 2 == 0, F.slice(words, cut + 1, n)).otherwise(F.slice(words, F.lit(1), n - (length - cut)))


def rest_variants(rest: Column, which: Column, key: Column) -> Column:
    """array<long>: keys of the deletion variants of the half outside the key; for the first two keys the whole half comes first.

    A sequence of words is hashed as the exclusive or of its words' hashes with their places, so that leaving a word out takes one
    step from the variant before it, whatever the length.  Equal sequences have equal hashes; others are told apart by the verification.
    """
    none = F.lit(0).cast("long")
    size = F.size(rest)
    own = F.transform(rest, lambda w, j: F.xxhash64(w, j))
    # what a word adds where one before it was left out
    moved = F.transform(F.slice(rest, F.lit(2), size), lambda w, j: F.xxhash64(w, j))
    xor = lambda x: F.aggregate(x, none, lambda t, h: t.bitwiseXOR(h))

    def at_own_place(h: Column) -> Column:
        """Variants that name the place left out: the whole without the word's own hash."""
        return F.flatten(F.transform(F.array(xor(h)), lambda t: F.concat(F.array(F.xxhash64(key, t)), F.transform(h, lambda x, i: F.xxhash64(key, t.bitwiseXOR(x), i)))))

    def moved_up(h: Column) -> Column:
        """Variants that are lines themselves: that without word i + 1 differs from that without word i in the word at place i."""
        steps = F.zip_with(F.slice(own, F.lit(1), size - 1), h, lambda x, y: x.bitwiseXOR(y))
        chain = F.aggregate(steps, F.array(xor(h)), lambda done, x: F.concat(done, F.array(F.element_at(done, -1).bitwiseXOR(x))))
        return F.transform(chain, lambda t: F.xxhash64(key, t))

    bound = lambda values, use: F.get(F.transform(F.array(values), use), 0)
    return F.when(which < 2, bound(own, at_own_place)).when(size > 0, bound(moved, moved_up)).otherwise(F.slice(F.array(none), 1, 0))


def within_one(a: Column, b: Column) -> Column:
    """Whether two word arrays are at most one word edit apart: what their ends share covers all but one word."""
    short, long = F.least(F.size(a), F.size(b)), F.greatest(F.size(a), F.size(b))

    def agree(x: Column, y: Column) -> Column:
        differs = F.array_position(F.zip_with(F.slice(x, F.lit(1), short), F.slice(y, F.lit(1), short), lambda p, q: p == q), False)
        return F.when(differs == 0, short.cast("long")).otherwise(differs - 1)

    return agree(a, b) + agree(F.reverse(a), F.reverse(b)) >= long - 1


def near_lines(docs: DataFrame, lines: DataFrame) -> DataFrame:
    """(ha, hb): distinct lines that have an earlier near line."""
    keyed = lines.filter("keys is not null").select("ha", "hb", "first", F.posexplode("keys").alias("which", "key"))
    # keys held by more than one line: a frequent key is one small row from each task
    shared = materialize(keyed.groupBy("key").agg(F.min("ha").alias("lo"), F.max("ha").alias("hi")).filter("lo <> hi").select("key"))
    live = materialize(keyed.filter(has_bit(bit_table(shared, "key"), "key")).join(shared, "key", "left_semi"))
    cells = bit_table(live, "ha")
    wanted = live.select("ha", "hb", "first").distinct()
    # the words of these lines, each from its first place
    found = numbered_lines(docs).filter(has_bit(cells, "ha")).select("ha", "hb", F.struct(F.col("doc_id").isNotNull().alias("known"), "doc_id", "line_no", "text_key").alias("first"), words_of(F.col("line")).alias("words"))
    words = materialize(found.join(wanted, ["ha", "hb", "first"], "left_semi").dropDuplicates(["ha", "hb"]))
    rests = live.select("ha", "hb", "which", "key").join(words, ["ha", "hb"]).select("ha", "hb", "first", "which", "key", outside(F.col("words"), F.col("which")).alias("rest"))
    numbered = materialize(rests).select("ha", "hb", "first", "which", F.posexplode(rest_variants(F.col("rest"), F.col("which"), F.col("key"))).alias("at", "k"))
    places = F.col("which") < 2
    every = numbered.select("ha", "hb", "first", "k", (places & (F.col("at") == 0)).alias("own"), (places & (F.col("at") > 0)).alias("same"))
    # the same in small: variants that more than one line emits
    common = materialize(every.groupBy("k").agg(F.min("ha").alias("lo"), F.max("ha").alias("hi")).filter("lo <> hi").select("k"))
    emitted = materialize(every.filter(has_bit(bit_table(common, "k"), "k")).join(common, "k", "left_semi"))
    place = F.struct("first", "ha", "hb")
    heads = emitted.groupBy("k", "same").agg(F.min(F.when(F.col("same") | F.col("own"), place)).alias("owner"), F.min(F.when(~F.col("own"), place)).alias("others"))
    met = emitted.join(heads, ["k", "same"])
    other = F.when(F.col("own"), F.col("others")).otherwise(F.col("owner"))
    pairs = met.select("ha", "hb", "first", other.alias("o")).filter(F.col("o").isNotNull() & (F.col("o.first") < F.col("first"))).select("ha", "hb", F.col("o.ha").alias("ea"), F.col("o.hb").alias("eb")).distinct()
    text = words.select("ha", "hb", "words")
    checked = pairs.join(text, ["ha", "hb"]).join(text.select(F.col("ha").alias("ea"), F.col("hb").alias("eb"), F.col("words").alias("earlier")), ["ea", "eb"])
    return checked.filter(within_one(F.col("words"), F.col("earlier"))).select("ha", "hb").distinct()


def marks(docs: DataFrame) -> DataFrame:
    """(doc_id, text_key, bits): for every 64 lines of a text, bits of the lines that stay and of first lines that an earlier one is near."""
    lines = materialize(distinct_lines(docs))
    near = near_lines(docs, lines).withColumn("gone", F.lit(True))
    told = lines.select("ha", "hb", "first").join(near, ["ha", "hb"], "left").select("first.*", F.col("gone").isNotNull().alias("gone"))
    bit = F.expr("shiftleft(1L, cast(line_no % 64 as int))")
    chunks = told.groupBy("doc_id", "text_key", F.floor(F.col("line_no") / 64).cast("int").alias("chunk")).agg(F.bit_or(F.when(~F.col("gone"), bit)).alias("keep"), F.bit_or(F.when(F.col("gone"), bit)).alias("near"))
    return chunks.groupBy("doc_id", "text_key").agg(F.collect_list(F.struct("chunk", F.coalesce("keep", F.lit(0).cast("long")).alias("keep"), F.coalesce("near", F.lit(0).cast("long")).alias("near"))).alias("bits"))


def dedup(docs: DataFrame) -> DataFrame:
    """docs with texts rebuilt from their kept lines, and columns __lines, __exact, __near: lines that are not blank, and those that went."""
    own = docs.withColumn("__key", F.xxhash64("text"))
    told = marks(docs).withColumnsRenamed({"doc_id": "__doc", "text_key": "__text_key", "bits": "__bits"})
    joined = own.join(told, F.col("doc_id").cast("long").eqNullSafe(F.col("__doc")) & (F.col("__key") == F.col("__text_key")), "left")
    joined = joined.withColumn("__rows", F.split("text", "\n", -1))
    rows = F.col("__rows")
    blank = lambda line: F.btrim(line, F.lit(" \t\r")) == ""
    by_chunk = F.map_from_entries(F.transform("__bits", lambda b: F.struct(b["chunk"], b["keep"])))
    last = F.floor((F.size(rows) - 1) / F.lit(64)).cast("int")
    dense = F.transform(F.sequence(F.lit(0), F.greatest(last, F.lit(0))), lambda c: F.coalesce(F.element_at("__map", c), F.lit(0).cast("long")))
    prepared = joined.withColumn("__map", F.coalesce(by_chunk, F.map_from_arrays(F.array().cast("array<int>"), F.array().cast("array<bigint>")))).withColumn("__dense", dense)
    stays = lambda i: F.get(F.col("__dense"), F.floor(i / F.lit(64)).cast("int")).bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), (i % 64).cast("int"))) != 0
    kept = F.filter(rows, lambda line, i: blank(line) | stays(i))
    total = lambda name: F.coalesce(F.aggregate("__bits", F.lit(0), lambda n, b: n + F.bit_count(b[name])), F.lit(0))
    counted = prepared.withColumns({"__lines": F.coalesce(F.size(F.filter(rows, lambda line: ~blank(line))), F.lit(0)), "__near": total("near"), "__keep": total("keep")})
    counted = counted.withColumn("__exact", F.greatest(F.col("__lines") - F.col("__near") - F.col("__keep"), F.lit(0)))
    return counted.withColumn("text", F.array_join(kept, "\n")).drop("__key", "__doc", "__text_key", "__bits", "__map", "__dense", "__keep", "__rows")


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines that every document keeps and loses, and the digest of what stays."""
    got = dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return got.select("doc_id", F.col("__lines").cast("long").alias("n_lines"), F.col("__exact").cast("long").alias("n_exact"), F.col("__near").cast("long").alias("n_near"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))
