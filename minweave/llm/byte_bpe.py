"""Byte-level BPE encoding and decoding: ranked merges folded over the bytes of distinct words.

Texts are split by the vocabulary's own pattern.  Within a partition every distinct word is encoded once, by merging the adjacent pair
of lowest rank, the leftmost of equals, until none has a rank.  There is no shuffle, so no hot word, and the dictionary held by a task
is bounded (``DICTIONARY``): when full, it starts anew.  Decoding joins the binary pieces of the ids.

The fold has two forms with the same ids (``fold``):

* ``"arrays"``: one Arrow pass; the new words of a stretch of texts are rows of byte arrays that take their merges side by side (``Merges``).
* ``"expressions"``: Spark higher-order functions.  An Arrow pass numbers the words and puts each new word, once, ahead of the texts that
  use it; ``aggregate`` folds the word's bytes under a literal rank map; a second Arrow pass strings the words' ids together.  Ranks are dealt by
  hash into maps of a few keys, since a lookup in a map column scans its keys; bytes are held as characters of the same code, so pieces
  join as strings.  Its lambdas are interpreted, which costs some ten times as much for each word.

Words above ``LONG`` bytes, for which a fold is quadratic, are merged with a heap, to the same ids.

Defined results: null is the empty text; a text without words has no ids, and its digest is that of no bytes.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import json
from collections.abc import Callable, Iterator
from copy import copy
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.llm.common import table, text_of

DICTIONARY = 400_000  # distinct words that a task holds at a time
LONG = 400
CHUNK = 200  # words in a dictionary row
ABSENT = 1 << 30  # rank of a pair that no merge makes
SEPARATOR = "Ā"
STRETCH = 2_000_000  # characters of texts whose new words are folded together
CELLS = 1 << 21  # bytes of words that merge side by side

# The code points that count as white space in the split pattern.
WHITE = r"\t-\r\x{20}\x{85}\x{A0}\x{1680}\x{2000}-\x{200A}\x{2028}\x{2029}\x{202F}\x{205F}\x{3000}"


def java_pattern(pattern: str) -> str:
    """The split pattern with white space spelled out, since Java's class is ASCII only."""
    out, inside, i = [], False, 0
    while i < len(pattern):
        pair = pattern[i : i + 2]
        if pair == r"\s":
            out.append(WHITE if inside else f"[{WHITE}]")
            i += 2
        elif pair == r"\S":
            out.append(f"[^{WHITE}]")
            i += 2
        elif pattern[i] == "\\":
            out.append(pair)
            i += 2
        else:
            inside = {"[": True, "]": False}.get(pattern[i], inside)
            out.append(pattern[i])
            i += 1
    return "".join(out)


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(piece): int(rank) for piece, rank in map(bytes.split, lines)}


def as_characters(word: bytes) -> str:
    """Bytes as the characters of the same code."""
    return word.decode("latin-1")


def _shard(piece: str, shards: int) -> int:
    """Where Spark's xxhash64 puts a piece."""
    return xxhash.xxh64_intdigest(piece.encode(), 42) & shards - 1


@lru_cache(maxsize=4)
def rank_shards(path: str) -> tuple[str, str, int]:
    """The rank map as JSON, dealt by hash into maps of a few keys each; the pieces by rank, joined; number of maps."""
    ranks = {as_characters(piece): rank for piece, rank in load_ranks(path).items()}
    shards = 1 << max(2, (len(ranks) // 5).bit_length())
    maps: list[dict[str, int]] = [{} for _ in range(shards)]
    pieces = [""] * (max(ranks.values()) + 1)
    for piece, rank in ranks.items():
        maps[_shard(piece, shards)][piece] = rank
        pieces[rank] = piece
    return json.dumps(maps), SEPARATOR.join(pieces), shards


class RankMap:
    """The vocabulary as literals of the plan; words and pieces are bytes held as characters."""

    def __init__(self, path: str):
        maps, pieces, self.shards = rank_shards(path)
        self.maps = F.from_json(F.lit(maps), "array<map<string,int>>")
        self.pieces = F.split(F.lit(pieces), SEPARATOR)

    def bound(self, build: Callable[[RankMap], Column]) -> Column:
        """What build makes of this map, the map's literals standing in the plan once."""
        one = F.array(F.struct(self.maps.alias("maps"), self.pieces.alias("pieces")))

        def inside(held: Column) -> Column:
            ranks = copy(self)
            ranks.maps, ranks.pieces = held["maps"], held["pieces"]
            return build(ranks)

        return F.get(F.transform(one, inside), 0)

    def rank(self, piece: Column) -> Column:
        """The piece's rank, or ABSENT."""
        return F.coalesce(F.get(self.maps, F.xxhash64(piece).bitwiseAND(F.lit(self.shards - 1)).cast("int"))[piece], F.lit(ABSENT))

    def decode(self, ids: Column) -> Column:
        """Binary: the pieces of the ids, joined."""
        return F.encode(F.array_join(F.transform(ids, lambda i: F.get(self.pieces, i)), ""), "ISO-8859-1")

    def encode(self, word: Column) -> Column:
        """array<int>: the ids of one word of characters, by a fold that looks for a pair and merges it in turn."""
        n = F.length(word)
        parts = F.transform(F.sequence(F.lit(1), n), lambda i: F.substr(word, i, F.lit(1)))
        pairs = F.transform(F.sequence(F.lit(1), n - 1), lambda i: self.rank(F.substr(word, i, F.lit(2))))
        start = F.struct(parts.alias("p"), pairs.alias("r"), F.lit(0).alias("i"))

        def step(state: Column, turn: Column) -> Column:
            p, r, i = state["p"], state["r"], state["i"]
            low = F.array_min(r)
            seek = F.struct(p.alias("p"), r.alias("r"), F.when(low < ABSENT, F.array_position(r, low).cast("int")).otherwise(F.lit(0)).alias("i"))
            new = F.concat(F.get(p, i - 1), F.get(p, i))
            ahead = self.rank(F.concat(new, F.get(p, i + 1)))
            behind = F.when(i > 1, F.concat(F.slice(r, 1, i - 2), F.array(self.rank(F.concat(F.get(p, i - 2), new))))).otherwise(F.lit(None))
            after = F.when(i < F.size(r), F.concat(F.array(ahead), F.slice(r, i + 2, F.lit(LONG)))).otherwise(F.lit(None))
            none = F.slice(r, 1, 0)
            merged = F.struct(
                F.concat(F.slice(p, 1, i - 1), F.array(new), F.slice(p, i + 2, F.lit(LONG))).alias("p"),
                F.concat(F.coalesce(behind, none), F.coalesce(after, none)).alias("r"),
                F.lit(0).alias("i"),
            )
            return F.when(turn == 0, seek).when(i == 0, state).otherwise(merged)

        turns = F.transform(F.sequence(F.lit(0), 2 * n - 3), lambda k: k % 2)
        folded = F.aggregate(turns, start, step, lambda s: F.transform(s["p"], self.rank))
        whole = self.rank(word)
        return F.when(whole < ABSENT, F.array(whole)).otherwise(folded)


def merge_long(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """The ids of a long word with a heap of pairs, O(n log n)."""
    part = [word[i : i + 1] for i in range(len(word))]
    ahead, back, alive = list(range(1, len(part) + 1)), list(range(-1, len(part) - 1)), [True] * len(part)
    heap: list[tuple[int, int, int, int]] = []

    def push(i: int) -> None:
        j = ahead[i]
        if i >= 0 and j < len(part) and (rank := ranks.get(part[i] + part[j])) is not None:
            heapq.heappush(heap, (rank, i, len(part[i]), len(part[j])))

    for i in range(len(part) - 1):
        push(i)
    while heap:
        _, i, left, right = heapq.heappop(heap)
        j = ahead[i]
        if not alive[i] or j >= len(part) or len(part[i]) != left or len(part[j]) != right:
            continue
        part[i] += part[j]
        alive[j], ahead[i] = False, ahead[j]
        if ahead[j] < len(part):
            back[ahead[j]] = i
        push(i)
        if back[i] >= 0:
            push(back[i])
    return [ranks[part[i]] for i in range(len(part)) if alive[i]]


class Merges:
    """The vocabulary as a table of pairs of ids; words merge side by side."""

    def __init__(self, path: str):
        self.ranks = load_ranks(path)
        self.pieces = [b""] * (max(self.ranks.values()) + 1)
        for piece, rank in self.ranks.items():
            self.pieces[rank] = piece
        self.decimal = [str(i).encode() for i in range(len(self.pieces))]
        self.single = np.array([self.ranks[bytes([b])] for b in range(256)], np.int32)
        get = self.ranks.get
        pairs = [(left, right, rank) for piece, rank in self.ranks.items() for i in range(1, len(piece)) if (left := get(piece[:i])) is not None and (right := get(piece[i:])) is not None]
        left, right, rank = np.array(pairs, np.int64).reshape(-1, 3).T
        self._fill(left << 32 | right, rank.astype(np.int32))

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * np.int64(-7046029254386353131)) >> 40) & self.mask

    def _fill(self, keys: np.ndarray, ranks: np.ndarray) -> None:
        """Open addressing at a load of a quarter at most."""
        self.mask = (1 << max(4, (4 * len(keys)).bit_length())) - 1
        self.keys, self.values = np.full(self.mask + 1, -1, np.int64), np.full(self.mask + 1, ABSENT, np.int32)
        at = self._slot(keys)
        while len(keys):
            free = self.keys[at] == -1
            self.keys[at[free]] = keys[free]  # of several the last stays
            placed = self.keys[at] == keys
            self.values[at[placed]] = ranks[placed]
            keys, ranks, at = keys[~placed], ranks[~placed], (at[~placed] + 1) & self.mask

    def of_pairs(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair of ids, or ABSENT; -1 stands for no neighbour."""
        wanted = left.astype(np.int64) << 32 | right.astype(np.int64)
        at = self._slot(wanted)
        found = self.keys[at]
        out = np.where(found == wanted, self.values[at], ABSENT).astype(np.int32)
        out[wanted < 0] = ABSENT
        open_ = np.flatnonzero((found != wanted) & (found != -1) & (wanted >= 0))
        while len(open_):
            at[open_] = (at[open_] + 1) & self.mask
            found = self.keys[at[open_]]
            hit = found == wanted[open_]
            out[open_[hit]] = self.values[at[open_[hit]]]
            open_ = open_[~hit & (found != -1)]
        return out

    def _side_by_side(self, words: list[bytes]) -> list[list[int]]:
        """Ids of words of about one length: every turn merges one pair of each word that still has one."""
        n, lengths = len(words), np.fromiter(map(len, words), np.int64, len(words))
        wide = int(lengths.max()) + 2  # a place without a neighbour at either end
        ids = np.full((n, wide), -1, np.int32)
        inside = np.arange(wide - 1)[None, :] < lengths[:, None]
        ids[:, 1:][inside] = self.single[np.frombuffer(b"".join(words), np.uint8)]
        ranks = self.of_pairs(ids[:, :-1].ravel(), ids[:, 1:].ravel()).reshape(n, wide - 1)
        after = np.tile(np.arange(1, wide + 1, dtype=np.int16), (n, 1))
        before = np.tile(np.arange(-1, wide - 1, dtype=np.int16), (n, 1))
        row = np.arange(n)
        while len(row):
            i = ranks[row].argmin(axis=1)
            low = ranks[row, i]
            more = low < ABSENT
            row, i, low = row[more], i[more], low[more]
            if not len(row):
                break
            gone = after[row, i]
            right, left = after[row, gone], before[row, i]
            ids[row, i], ids[row, gone], ranks[row, gone] = low, -1, ABSENT
            after[row, i], before[row, right] = right, i
            ranks[row, i] = self.of_pairs(low, ids[row, right])
            ranks[row, left] = self.of_pairs(ids[row, left], low)
        held = ids >= 0
        flat, ends = ids[held].tolist(), held.sum(axis=1).cumsum().tolist()
        return [flat[a:b] for a, b in zip([0, *ends], ends)]

    def encode(self, words: list[bytes]) -> list[list[int]]:
        """Ids of each word."""
        out: list[list[int]] = [[]] * len(words)
        classes: dict[int, list[int]] = {}
        for k, word in enumerate(words):
            whole = self.ranks.get(word)
            if whole is not None:
                out[k] = [whole]
            elif len(word) > LONG:
                out[k] = merge_long(word, self.ranks)
            elif word:
                classes.setdefault((len(word) - 1).bit_length(), []).append(k)
        for bits, members in classes.items():
            block = max(1, CELLS >> bits)
            for a in range(0, len(members), block):
                part = members[a : a + block]
                for k, ids in zip(part, self._side_by_side([words[k] for k in part])):
                    out[k] = ids
        return out

    def decode(self, ids: list[int]) -> bytes:
        """The pieces of the ids, joined."""
        return b"".join(map(self.pieces.__getitem__, ids))


@lru_cache(maxsize=2)
def merges(path: str) -> Merges:
    return Merges(path)


def _stretches(texts: list[str]) -> Iterator[tuple[int, int]]:
    """Bounds of runs of texts of STRETCH characters in all, or of one text."""
    start = held = 0
    for k, text in enumerate(texts):
        if held and held + len(text) > STRETCH:
            yield start, k
            start, held = k, 0
        held += len(text)
    if start < len(texts):
        yield start, len(texts)


def _fold(path: str, pattern: str, digest: bool):
    """Arrow pass: texts to ids and decoded bytes, or their digests; each word folded once while the dictionary holds it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, split = merges(path), regex.compile(pattern).findall
        number: dict[str, int] = {}
        listed: list = []
        decoded: list[bytes] = []
        count: list[int] = []
        for batch in batches:
            docs, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for a, b in _stretches(texts):
                words = [split(text) for text in texts[a:b]]
                distinct = set().union(*words)
                new = [w for w in distinct if w not in number]
                if number and len(number) + len(new) > DICTIONARY:
                    number, listed, decoded, count = {}, [], [], []
                    new = list(distinct)
                for w, ids in zip(new, held.encode([w.encode() for w in new])):
                    number[w] = len(count)
                    count.append(len(ids))
                    listed.append(b" ".join(map(held.decimal.__getitem__, ids)) if digest else ids)
                    decoded.append(held.decode(ids))
                rows = []
                for doc, text in zip(docs[a:b], words):
                    at = list(map(number.__getitem__, text))
                    total, back, coded = sum(map(count.__getitem__, at)), b"".join(map(decoded.__getitem__, at)), map(listed.__getitem__, at)
                    if digest:
                        rows.append((doc, total, hashlib.sha256(b" ".join(coded)).hexdigest(), hashlib.sha256(back).hexdigest()))
                    else:
                        rows.append((doc, total, [i for ids in coded for i in ids], back))
                yield _rows(rows, digest)

    return run


NUMBERED = pa.schema([("doc_id", pa.int64()), ("fresh", pa.bool_()), ("words", pa.list_(pa.string())), ("ready", pa.list_(pa.list_(pa.int32()))), ("numbers", pa.list_(pa.int32()))])


def _number(path: str):
    """Arrow pass: texts as numbers of words, each new word ahead of its first text."""
    held: list[dict[bytes, int]] = []

    def ids_of(word: bytes) -> list[int] | None:
        if len(word) <= LONG:
            return None
        if not held:
            held.append(load_ranks(path))
        return merge_long(word, held[0])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number: dict[str, int] = {}
        fresh = True
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                batch = whole.slice(at, 256)
                lists = batch.column(1)
                coded = lists.flatten().dictionary_encode()
                values = coded.dictionary.to_pylist()
                if len(number) + len(values) > DICTIONARY and number:
                    number, fresh = {}, True
                new = [w for w in values if w not in number]
                for w in new:
                    number[w] = len(number)
                # a row for each CHUNK of words; a long word comes merged
                rows = []
                for i in range(0, len(new), CHUNK):
                    part = new[i : i + CHUNK]
                    raw = [w.encode() for w in part]
                    rows.append(([as_characters(w) for w in raw], [ids_of(w) for w in raw]))
                if fresh and not rows:
                    rows.append(([], []))
                if rows:
                    k = len(rows)
                    yield pa.record_batch([pa.nulls(k, pa.int64()), pa.array([fresh and i == 0 for i in range(k)]), pa.array([r[0] for r in rows], pa.list_(pa.string())), pa.array([r[1] for r in rows], pa.list_(pa.list_(pa.int32()))), pa.nulls(k, pa.list_(pa.int32()))], schema=NUMBERED)
                    fresh = False
                to = np.fromiter((number[w] for w in values), np.int32, len(values))
                flat = to[coded.indices.to_numpy(zero_copy_only=False)] if len(values) else np.zeros(0, np.int32)
                lengths = lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
                offsets = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
                n = batch.num_rows
                yield pa.record_batch([batch.column(0), pa.array([False] * n), pa.nulls(n, pa.list_(pa.string())), pa.nulls(n, pa.list_(pa.list_(pa.int32()))), pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))], schema=NUMBERED)

    return run


OUT = "doc_id long, n_tokens long, ids array<int>, decoded binary"
DIGEST = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def _rows(rows: list[tuple], digest: bool) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string()] if digest else [pa.int64(), pa.int64(), pa.list_(pa.int32()), pa.binary()]
    names = [x.split()[0] for x in (DIGEST if digest else OUT).split(", ")]
    return pa.record_batch([pa.array(list(x), t) for x, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)


def _assemble(digest: bool):
    """Arrow pass: what the words' ids and bytes make of each text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        listed: list = []
        count: list[int] = []
        decoded: list[bytes] = []
        for batch in batches:
            ids_col, fresh, codes, bytes_col, numbers = (batch.column(i) for i in range(5))
            starts = numbers.is_valid().to_pylist()
            fresh_list = fresh.to_pylist()
            rows: list[tuple] = []
            if any(not x for x in starts):
                codes_list, bytes_list = codes.to_pylist(), bytes_col.to_pylist()
            docs = ids_col.to_pylist()
            for k, is_text in enumerate(starts):
                if not is_text:
                    if fresh_list[k]:
                        listed, count, decoded = [], [], []
                    for ids in codes_list[k] or []:
                        listed.append(" ".join(map(str, ids)).encode() if digest else ids)
                        count.append(len(ids))
                    decoded += bytes_list[k] or []
                    continue
                got = numbers[k].values.to_pylist()
                total = sum([count[i] for i in got])
                if digest:
                    rows.append((docs[k], total, hashlib.sha256(b" ".join([listed[i] for i in got])).hexdigest(), hashlib.sha256(b"".join([decoded[i] for i in got])).hexdigest()))
                else:
                    rows.append((docs[k], total, [x for i in got for x in listed[i]], b"".join([decoded[i] for i in got])))
            if rows:
                yield _rows(rows, digest)

    return run


def encode_texts(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", digest: bool = False, fold: str = "arrays") -> DataFrame:
    """(doc_id, n_tokens, ids, decoded) of each text; with digest, digests of ids and decoded bytes instead."""
    if fold == "arrays":
        return df.select(F.col(id_col).cast("long").alias("doc_id"), text_of(text_col).alias("text")).mapInArrow(_fold(path, pattern, digest), DIGEST if digest else OUT)
    if fold != "expressions":
        raise ValueError(f"no such fold: {fold}")
    ranks = RankMap(path)
    tokens = F.regexp_extract_all(text_of(text_col), F.lit(java_pattern(pattern)), F.lit(0))
    numbered = df.select(F.col(id_col).cast("long").alias("doc_id"), tokens.alias("tokens")).mapInArrow(_number(path), "doc_id long, fresh boolean, words array<string>, ready array<array<int>>, numbers array<int>")
    codes = ranks.bound(lambda m: F.zip_with("words", "ready", lambda word, ready: F.when(ready.isNotNull(), ready).otherwise(m.encode(word))))
    coded = numbered.select("doc_id", "fresh", codes.alias("codes"), "numbers")
    coded = coded.select("doc_id", "fresh", "codes", ranks.bound(lambda m: F.transform("codes", m.decode)).alias("pieces"), "numbers")
    return coded.mapInArrow(_assemble(digest), DIGEST if digest else OUT)


def op10_byte_bpe(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    """Every text of documents encoded and decoded again."""
    from minweave import _tokenizer_assets

    return encode_texts(table(spark, sf_dir, "documents"), path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, digest=True)
