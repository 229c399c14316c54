"""Best-fit packing of documents into sequences, then a swap-based local search.

Pieces of the full length stand alone.  The rest is packed as counts by length, a table whose size is bounded by the sequence
length whatever the corpus: best-fit decreasing over classes of equal bins, then moves, one-for-one and two-for-one
exchanges between underfull bins that raise the sum of squared fills until bins empty.  The plan says which ranks of
each length go to which sequences; ranks come from a range partitioning by length, so no length is gathered in one task.

Defined results: null and empty texts have only their end token; repeated rows are packed like others; an empty table gives no rows.
"""

from __future__ import annotations

import itertools
import json
import re
import zlib
from bisect import bisect_left, insort
from collections import defaultdict
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.llm.common import materialize, table, text_of

CAPACITY = 4096
END = 1
CACHE = 300_000  # words whose ids a task holds at a time, beside those of one slice
SLICE = 2_000_000  # characters of texts after which they are split
LINE = 200  # words that the tokenizer takes as one text
LEARN = 10_000  # words for which the tokenizer is asked in one call
SEARCH_BINS = 1500  # bins in a block of the local search, which covers all underfull bins
SEARCH_ROUNDS = 4

# Letters and numerals among the characters for which the tokenizer's own normalizing and splitting is replayed here.
LETTERS = "a-zªµºß-öø-ÿ"
NUMERALS = "0-9²³¹¼½¾"


def word_ids(tokenizer_json: str) -> Callable[[list[str]], list[bytes]]:
    """A function from texts to their ids as little-endian unsigned 32-bit integers.

    Texts of Latin-1 characters and common punctuation are cut at white space in Arrow; the tokenizer's own splitting is replayed on
    each distinct run between, and its model is asked once for each word, for many words in a call.  Texts with other characters, or in
    which a special token may stand, go to the tokenizer whole.  Both give the ids of ``encode(text, add_special_tokens=False)``.
    """
    import os

    from tokenizers import Tokenizer, pre_tokenizers

    os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
    tokenizer = Tokenizer.from_str(tokenizer_json)
    model = Tokenizer(tokenizer.model)  # for words that are lower-cased and split already
    model.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
    vocabulary = tokenizer.get_vocab()
    suffix = json.loads(tokenizer_json)["model"]["end_of_word_suffix"]
    ends = np.zeros(max(vocabulary.values()) + 1, bool)
    ends[[number for piece, number in vocabulary.items() if piece.endswith(suffix)]] = True
    special = re.compile("|".join(re.escape(t.content) for t in tokenizer.get_added_tokens_decoder().values()) or "(?!)").search
    plain = re.compile("[\t-\r -~¡-ÿ–—‘’“”…€]*").fullmatch
    split = re.compile(f"[{LETTERS}]+|'(?:s|t|re|ve|m|ll|d)|[{NUMERALS}]|[^\t-\r {LETTERS}{NUMERALS}]+").findall
    held: dict[str, bytes] = {}
    again: set[str] = set()  # words met in more than one slice

    def exact(text: str) -> bytes:
        return np.array(tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def learn(words: list[str]) -> None:
        lines = [words[at : at + LINE] for at in range(0, len(words), LINE)]
        for line, got in zip(lines, model.encode_batch_fast([" ".join(x) for x in lines], add_special_tokens=False), strict=True):
            found = np.array(got.ids, "<u4")
            cuts = (np.flatnonzero(ends[found]) + 1).tolist()
            if len(cuts) != len(line):  # not one end for each word
                held.update((word, exact(word)) for word in line)
                continue
            raw = found.tobytes()
            held.update((word, raw[4 * low : 4 * high]) for word, low, high in zip(line, [0, *cuts[:-1]], cuts, strict=True))

    def know(words: set[str]) -> None:
        again.update(words.intersection(held))
        if len(held) + len(words) > CACHE:
            kept = {word: held[word] for word in again} if len(again) <= CACHE // 2 else {}
            held.clear()
            again.clear()
            held.update(kept)
        new = list(words.difference(held))
        for at in range(0, len(new), LEARN):
            learn(new[at : at + LEARN])

    def some(texts: list[str]) -> list[bytes]:
        easy = [bool(plain(x)) and not special(x) for x in texts]
        cut = pc.ascii_split_whitespace(pc.utf8_lower(pa.array([x for x, e in zip(texts, easy, strict=True) if e], pa.large_string())))
        coded = cut.flatten().dictionary_encode()
        words = [(run,) if run.isalpha() else split(run) for run in coded.dictionary.to_numpy(zero_copy_only=False)]
        know(set(itertools.chain.from_iterable(words)))
        each = [held[own[0]] if len(own) == 1 else b"".join(map(held.__getitem__, own)) for own in words]
        sizes = np.array(list(map(len, each)), np.int64) // 4
        which = coded.indices.to_numpy()
        lengths = sizes[which]
        stops = np.concatenate([[0], np.cumsum(lengths)])
        first = (np.cumsum(sizes) - sizes)[which] - stops[:-1]
        raw = np.frombuffer(b"".join(each), "<u4")[np.repeat(first, lengths) + np.arange(stops[-1])].tobytes()
        bounds = (4 * stops[cut.offsets.to_numpy()]).tolist()
        own = iter(zip(bounds[:-1], bounds[1:], strict=True))
        return [raw[slice(*next(own))] if e else exact(x) for x, e in zip(texts, easy, strict=True)]

    def ids(texts: list[str]) -> list[bytes]:
        sliced, at, size = [], 0, 0
        for to, text in enumerate(texts, 1):
            size += len(text)
            if size >= SLICE or to == len(texts):
                sliced += some(texts[at:to])
                at, size = to, 0
        return sliced

    return ids


PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def pieces(df: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): each text's ids and the end token, cut only where longer than a sequence."""
    with open(tokenizer_path, encoding="utf-8") as file:
        content = df.sparkSession.sparkContext.broadcast(file.read())
    end = np.array([END], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = word_ids(content.value)
        for batch in batches:
            rows = []
            for doc_id, own in zip(batch.column(0).to_pylist(), ids(batch.column(1).to_pylist()), strict=True):
                raw = own + end
                for number, at in enumerate(range(0, len(raw), 4 * capacity)):
                    part = raw[at : at + 4 * capacity]
                    rows.append((doc_id, number, at // 4, len(part) // 4, zlib.crc32(part)))
            columns = list(zip(*rows, strict=True)) or [[]] * 5
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
            yield pa.record_batch([pa.array(list(c), k) for c, k in zip(columns, kinds, strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return df.select(F.col(id_col).cast("long").alias("doc_id"), text_of(text_col).alias("text")).mapInArrow(run, PIECES)


# A class of equal bins: how many, what is free in each, and the lengths each holds as a chain (length, copies, rest).
Chain = tuple | None


def best_fit(counts: dict[int, int], capacity: int) -> list[tuple[int, int, Chain]]:
    """Best-fit decreasing over counts by length: (bins, free, chain) classes."""
    room: dict[int, list[tuple[int, Chain]]] = defaultdict(list)
    free: list[int] = []

    def put(left: int, bins: int, chain: Chain) -> None:
        if bins:
            if not room[left]:
                insort(free, left)
            room[left].append((bins, chain))

    for length in sorted(counts, reverse=True):
        todo = counts[length]
        while todo:
            at = bisect_left(free, length)
            if at < len(free):
                left = free[at]
                bins, chain = room[left].pop()
                if not room[left]:
                    free.pop(at)
            else:
                left, chain = capacity, None
                bins = -(-todo // (capacity // length))
            each = left // length
            full = min(bins, todo // each)
            put(left - each * length, full, (length, each, chain))
            bins -= full
            todo -= full * each
            if bins and todo:
                part = min(todo, each)
                put(left - part * length, 1, (length, part, chain))
                bins -= 1
                todo -= part
            put(left, bins, chain) if chain is not None else None
    return [(bins, left, chain) for left in free for bins, chain in room[left]]


def unchain(chain: Chain) -> list[int]:
    out = []
    while chain is not None:
        length, copies, chain = chain
        out += [length] * copies
    return out


def local_search(bins: list[list[int]], capacity: int) -> list[list[int]]:
    """Moves, one-for-one and two-for-one exchanges out of the emptiest bins while the sum of squared fills rises.

    A bin gives to fuller ones until it is empty or no exchange helps; bins already full take no part.
    """
    bins = [sorted(b) for b in bins]
    fills = [sum(b) for b in bins]
    for _ in range(SEARCH_ROUNDS):
        least = -(-sum(fills) // capacity)
        if sum(f > 0 for f in fills) <= least:
            break
        changed = False
        for source in sorted((i for i, f in enumerate(fills) if f), key=fills.__getitem__):
            if not fills[source]:
                continue
            others = sorted((i for i, f in enumerate(fills) if i != source and 0 < f < capacity and f >= fills[source]), key=fills.__getitem__, reverse=True)
            for target in others:
                if not bins[source]:
                    break
                while bins[source]:
                    slack = capacity - fills[target]
                    give, take = _exchange(bins[source], bins[target], slack)
                    if not give:
                        break
                    for x in give:
                        bins[source].remove(x)
                        insort(bins[target], x)
                    if take:
                        bins[target].remove(take)
                        insort(bins[source], take)
                    gain = sum(give) - take
                    fills[source] -= gain
                    fills[target] += gain
                    changed = True
            if sum(f > 0 for f in fills) <= least:
                break
        if not changed:
            break
    return [b for b in bins if b]


def _exchange(source: list[int], target: list[int], slack: int) -> tuple[list[int], int]:
    """What the source gives and takes so that the fuller target gains most within its slack: a move, 1:1 or 2:1."""
    at = bisect_left(source, slack + 1)
    best: tuple[int, list[int], int] = (source[at - 1], [source[at - 1]], 0) if at else (0, [], 0)
    if best[0] == slack:
        return best[1], best[2]
    for take in set(target):
        want = take + slack
        at = bisect_left(source, want + 1)
        if at and source[at - 1] - take > best[0]:
            best = (source[at - 1] - take, [source[at - 1]], take)
        low, high = 0, len(source) - 1
        while low < high:
            both = source[low] + source[high]
            if both > want:
                high -= 1
            else:
                if both - take > best[0]:
                    best = (both - take, [source[low], source[high]], take)
                low += 1
    return best[1], best[2]


Class = tuple[int, int, Chain]


def search_blocks(classes: list[Class]) -> tuple[list[tuple[int, list[Chain]]], list[Class]]:
    """Blocks of at most SEARCH_BINS bins that cover all bins of the classes: (equal blocks that one search stands for, its bins).

    A power of two of equal blocks share out the bins of every class alike and are searched once; what a class has beyond that is
    shared out among half as many, and so on.  So blocks grow with classes and the logarithm of bins.  No class is left over.
    """
    left = [c[0] for c in classes]
    copies = 1
    while sum(n // copies for n in left) > SEARCH_BINS:
        copies *= 2
    out = []
    while copies:
        bins = [c[2] for c, n in zip(classes, left, strict=True) for _ in range(n // copies)]
        left = [n % copies for n in left]
        out += [(copies, bins[at : at + SEARCH_BINS]) for at in range(0, len(bins), SEARCH_BINS)]
        copies //= 2
    return out, []


def emptiest(classes: list[Class]) -> tuple[list[tuple[int, list[Chain]]], list[Class]]:
    """One more block, of the emptiest bins that the blocks left each on its own, and the classes beside it."""
    block, rest = [], []
    for bins, left, chain in sorted(classes, key=lambda c: -c[1]):
        use = min(bins, SEARCH_BINS - len(block))
        block += [chain] * use
        if bins > use:
            rest.append((bins - use, left, chain))
    return [(1, block)], rest


def plan(counts: dict[int, int], capacity: int = CAPACITY) -> dict[str, np.ndarray]:
    """For each length, runs of ranks: first rank, first sequence, copies in each sequence, first offset."""
    whole = counts.get(capacity, 0)
    classes = best_fit({k: v for k, v in counts.items() if k < capacity}, capacity)
    classes.sort(key=lambda c: (c[1] == 0, -c[1]))
    if sum(c[0] for c in classes) > -(-sum(k * v for k, v in counts.items() if k < capacity) // capacity):
        for blocks in (search_blocks, emptiest):
            made, rest = blocks([c for c in classes if c[1]])
            rest += [c for c in classes if not c[1]]
            for copies, block in made:
                for items in local_search([unchain(chain) for chain in block], capacity):
                    chain: Chain = None
                    for length in sorted(set(items)):
                        chain = (length, items.count(length), chain)
                    rest.append((copies, capacity - sum(items), chain))
            classes = rest
    runs: list[tuple[int, int, int, int, int]] = [(capacity, 0, 0, 1, 0)] if whole else []
    used: dict[int, int] = defaultdict(int)
    sequence = whole
    for bins, _, chain in classes:
        offset = 0
        while chain is not None:
            length, copies, chain = chain
            runs.append((length, used[length], sequence, copies, offset))
            used[length] += bins * copies
            offset += length * copies
        sequence += bins
    runs.sort()
    columns = np.array(runs, np.int64).reshape(-1, 5)
    return dict(zip(("length", "rank", "sequence", "copies", "offset"), columns.T, strict=True)) | {"sequences": np.array([sequence])}


PACKED = PIECES + ", sequence_id long, offset long"


def pack(cut: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Each piece with its sequence and offset there.

    Range partitioning by length (ties by a hash) puts the pieces of a length in a few neighbouring partitions; each
    row's rank within its partition and length is written down with the partition's number, and one row per pair of them
    (lengths plus partitions at most) comes to the driver, where the plan is made.
    """
    spark = cut.sparkSession
    cut = materialize(cut)

    def rank(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, seen = TaskContext.get().partitionId(), defaultdict(int)
        for batch in batches:
            lengths = batch.column(3).to_numpy()
            ranks = np.empty(len(lengths), np.int64)
            for length in np.unique(lengths):
                at = np.flatnonzero(lengths == length)
                ranks[at] = seen[int(length)] + np.arange(len(at))
                seen[int(length)] += len(at)
            yield pa.record_batch([*batch.columns, pa.array(np.full(len(lengths), part, np.int64)), pa.array(ranks)], names=[*batch.schema.names, "part", "rank"])

    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt = cut.withColumn("tie", F.xxhash64("doc_id", "piece", "ids_crc32")).repartitionByRange(parts, "length", "tie").drop("tie")
    ranked = materialize(dealt.mapInArrow(rank, PIECES + ", part long, rank long"))
    tally = ranked.groupBy("length", "part").agg(F.count("*").alias("n")).collect()
    counts: dict[int, int] = defaultdict(int)
    before: list[tuple[int, int, int]] = []
    for row in sorted(tally, key=lambda r: (r["length"], r["part"])):
        before.append((row["length"], row["part"], counts[row["length"]]))
        counts[row["length"]] += row["n"]
    made = plan(dict(counts), capacity)
    shared = spark.sparkContext.broadcast((made, {(a, b): c for a, b, c in before}))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        runs, first = shared.value
        key = runs["length"] << 40 | runs["rank"]
        for batch in batches:
            lengths, part, ranks = (batch.column(i).to_numpy() for i in (3, 5, 6))
            pairs, which = np.unique(np.stack([lengths, part]), axis=1, return_inverse=True)
            base = np.array([first[int(a), int(b)] for a, b in pairs.T], np.int64)
            total = ranks + base[which.reshape(-1)]
            run = np.searchsorted(key, lengths << 40 | total, "right") - 1
            index = total - runs["rank"][run]
            sequence = runs["sequence"][run] + index // runs["copies"][run]
            offset = runs["offset"][run] + index % runs["copies"][run] * lengths
            yield pa.record_batch([*batch.columns[:5], pa.array(sequence), pa.array(offset)], names=[*batch.schema.names[:5], "sequence_id", "offset"])

    return ranked.mapInArrow(place, PACKED)


def op6_packing(spark: SparkSession, sf_dir: str, tokenizer_path: str | None = None) -> DataFrame:
    """All documents cut and packed into sequences."""
    from minweave import _tokenizer_assets

    return pack(pieces(table(spark, sf_dir, "documents"), tokenizer_path or _tokenizer_assets.path("word_bpe_49k.json")))

