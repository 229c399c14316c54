"""Toxicity by weak supervision.

Many voters look at a text: hand-written lexicons and patterns in four languages, and lexicons of words and word beginnings
that the labelled sample holds more often in toxic than in other texts than chance explains, dealt over several voters.  All documents
vote, and the votes are counted by pattern.  A generative model of these counts (a hidden class; for each voter the chances of its votes
given the class; what the class leaves unexplained of two voters is their correlation, by which they share their weight) is fitted
by expectation-maximization without any label.  A linear classifier over words and word beginnings learns from the model's
posteriors on labelled and unlabelled rows; known labels serve to find lexicons and to calibrate the scores, and never vote.

The training rows are bounded (``SAMPLE`` labelled and ``POOL`` unlabelled rows, the smallest by a hash of the id); votes are counted over all
rows, a table of at most one row for each pattern of votes.

Defined results: null is the empty text; a text without features scores the base rate; without labels of both classes the
lexicon and pattern voters alone train the classifier; repeated labels of an id count as their largest; of rows that share a
training id the one whose text is smallest by its hash is learnt from.
"""

from __future__ import annotations

import contextlib
import ctypes
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.llm.common import table, text_of
from minweave.llm.linear import fit_logistic, fit_platt, sigmoid

SAMPLE = 5000  # labelled rows in the training sample, at most
POOL = 2000  # rows without labels in the training sample, at most
FEATURES = 1500  # words and beginnings the classifier weighs
THRESHOLD = 0.3
SLOTS = 1 << 22  # of hashes, in which a training's features are counted first
ROWS = 500  # training rows whose features are weighed at once
LEARNED_VOTERS = 8
STEMS = (4, 5, 6)  # lengths of word beginnings

# Seed lexicons of insults, by language.
SEEDS = {
    "en": "idiot moron stupid dumb loser scum trash worthless pathetic disgusting clown imbecile fool jerk freak filth garbage creep coward pig",
    "de": "idiot dummkopf blöd trottel abschaum versager widerlich ekelhaft arschloch schwein wertlos erbärmlich müll",
    "fr": "idiot imbécile stupide crétin ordure minable dégoûtant pathétique connard abruti salaud nul débile",
    "es": "idiota imbécil estúpido basura escoria patético asqueroso inútil payaso tonto cretino perdedor cerdo",
}
# Patterns of attack.
PATTERNS = {
    "address": r"\b(?:you|you're|youre|ur)\s+(?:are\s+)?(?:an?|such|so)\s+\w+",
    "threat": r"\b(?:kill|hurt|destroy|hate)\s+(?:you|them|him|her)\b",
    "silence": r"\bshut\s+up\b|\bgo\s+away\b|\bget\s+lost\b",
    "masked": r"\b[a-z]+[*@#$]{2,}[a-z]*\b",
}
# Words of which a text must hold one for a pattern to be looked for; none: two marks in a row.
GATES = {"address": {"you", "youre", "ur"}, "threat": {"kill", "hurt", "destroy", "hate"}, "silence": {"shut", "go", "get"}, "masked": set()}
MARKS = re.compile(r"[*@#$]{2}").search

WORD = re.compile(r"[^\W\d_]+").findall


def features_of(text: str) -> set[str]:
    """Distinct words; beginnings of words (marked by a star), and with a number those that so many distinct words share."""
    words = set(WORD(text.lower()))
    out = set(words)
    for n in STEMS:
        for stem, count in Counter([w[:n] for w in words if len(w) > n]).items():
            out.add(stem + "*")
            if count > 1:
                out.add(stem + "*2")
                if count > 3:
                    out.add(stem + "*4")
    return out


class Voters:
    """Votes of a text: 1 toxic, 0 none; the last voter says clean (-1) where no lexicon voter spoke."""

    def __init__(self, learned: list[set[str]]):
        self.lexicons = [set(words.split()) for words in SEEDS.values()] + learned
        self.patterns = [(GATES[name], re.compile(p, re.IGNORECASE)) for name, p in PATTERNS.items()]

    def votes(self, text: str, features: set[str]) -> list[int]:
        out = [int(not lexicon.isdisjoint(features)) for lexicon in self.lexicons]
        spoke = any(out)
        out += [int((not gate.isdisjoint(features) if gate else bool(MARKS(text))) and p.search(text) is not None) for gate, p in self.patterns]
        return [*out, -1 if not spoke else 0]


def learn_lexicons(toxic: Counter, clean: Counter, n1: int, n0: int, voters: int = LEARNED_VOTERS) -> list[set[str]]:
    """Features far commoner in toxic rows than chance would have it among so many features, dealt over voters by their support."""
    strong = []
    base = n1 / max(1, n1 + n0)
    needed = np.log(max(2, len(toxic))) + 2
    for feature, count in toxic.items():
        both = count + clean[feature]
        odds = np.log((count + 0.05) / max(1, n1)) - np.log((clean[feature] + 0.5) / max(1, n0))
        if count < 3 or odds <= 2.5 or not 0 < base < 1:
            continue
        p = count / both  # how unlikely so many toxic rows are: divergence from the base rate
        gain = both * (p * np.log(p / base) + ((1 - p) * np.log((1 - p) / (1 - base)) if p < 1 else 0.0))
        if gain >= needed:
            strong.append((-count * odds, feature))
    strong.sort()
    return [{f for _, f in strong[k::voters]} for k in range(voters)]


class LabelModel:
    """The hidden class behind patterns of votes in {-1, 0, 1}, fitted to how often each pattern occurs."""

    def __init__(self, votes: np.ndarray, counts: np.ndarray, rounds: int = 60):
        self.m = votes.shape[1]
        self.share = np.ones(self.m)
        self.gain, self.prior = np.zeros((3, self.m)), 0.1
        if len(votes):
            counts = counts.astype(np.float64)
            post = np.clip(0.05 + 0.3 * (votes == 1).sum(1), 0.02, 0.98)
            post = self._fit(votes, counts, post, rounds)
            self.share = self._dependence(votes, counts, post)
            self._fit(votes, counts, self.posterior(votes), rounds)

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        """Chance of class 1 for rows of votes."""
        shown = np.stack([votes == v for v in (-1, 0, 1)])
        return sigmoid(np.log(self.prior / (1 - self.prior)) + np.einsum("vnm,vm,m->n", shown, self.gain, self.share))

    def _fit(self, votes: np.ndarray, counts: np.ndarray, post: np.ndarray, rounds: int) -> np.ndarray:
        shown = np.stack([votes == v for v in (-1, 0, 1)]).astype(np.float64)
        for _ in range(rounds):
            self.prior = float(np.clip((counts * post).sum() / counts.sum(), 0.005, 0.5))
            # a voter's chances by class, with counts put in so that none is zero
            self.toxic = (shown * (counts * post)[None, :, None]).sum(1) + np.array([0.02, 1.0, 0.1])[:, None]
            self.clean = (shown * (counts * (1 - post))[None, :, None]).sum(1) + np.array([0.1, 1.0, 0.02])[:, None]
            self.gain = np.log(self.toxic / self.toxic.sum(0)) - np.log(self.clean / self.clean.sum(0))
            new = self.posterior(votes)
            moved, post = np.abs(new - post).max(), new
            if moved < 1e-6:
                break
        return post

    def _dependence(self, votes: np.ndarray, counts: np.ndarray, post: np.ndarray) -> np.ndarray:
        """Each voter's share of weight: row sums of the inverse of the residual correlations, which halve the weight of a voter that stands twice."""
        fired = (votes == 1) - post[:, None] * (self.toxic[2] / self.toxic.sum(0)) - (1 - post)[:, None] * (self.clean[2] / self.clean.sum(0))
        silent = (votes == -1) - post[:, None] * (self.toxic[0] / self.toxic.sum(0)) - (1 - post)[:, None] * (self.clean[0] / self.clean.sum(0))
        rest = fired - silent
        scale = np.sqrt((rest**2 * counts[:, None]).sum(0) / counts.sum()) + 1e-9
        tied = (rest * counts[:, None]).T @ rest / counts.sum() / np.outer(scale, scale)
        tied = np.clip(tied, 0, 0.95)
        np.fill_diagonal(tied, 1.0)
        return np.clip(np.linalg.solve(tied + 0.05 * np.eye(self.m), np.ones(self.m)), 0.1, 1.0)


class Scorer:
    """Weights of the features and the calibration."""

    def __init__(self, weights: dict[str, float], bias: float, slope: float, offset: float):
        self.weights, self.bias, self.slope, self.offset = weights, bias, slope, offset

    def score(self, text: str) -> float:
        get = self.weights.get
        total = self.bias + sum([get(f, 0.0) for f in features_of(text)])
        return float(sigmoid(np.array([self.slope * total + self.offset]))[0])


def make_voters(texts: list[str], y: np.ndarray) -> Voters:
    """The hand-written voters and those learnt from a labelled sample."""
    counts = (Counter(), Counter())
    for text, label in zip(texts, y, strict=True):
        counts[int(label)].update(features_of(text))
    clean, toxic = counts
    return Voters(learn_lexicons(toxic, clean, int(y.sum()), int(len(y) - y.sum())))


def train(texts: list[str], y: np.ndarray, voters: Voters, model: LabelModel) -> Scorer:
    """The classifier of the posteriors of all texts, calibrated on the first of them, whose labels y holds.

    Features are made twice rather than held, so memory stays small: first they are counted by ``SLOTS`` slots of their hashes, and only those
    whose slot has three are then named, held as numbers and counted each; the rare ones among them go.
    """
    filled = np.zeros(SLOTS, np.int32)
    for text in texts:
        np.add.at(filled, np.fromiter(map(hash, features_of(text)), np.int64) & SLOTS - 1, 1)
    often = filled >= 3
    del filled
    number: dict[str, int] = {}
    votes = np.zeros((len(texts), model.m), np.int8)
    held: list[np.ndarray] = []
    for i, text in enumerate(texts):
        features = features_of(text)
        votes[i] = voters.votes(text, features)
        named = list(features)
        kept = np.flatnonzero(often[np.fromiter(map(hash, named), np.int64) & SLOTS - 1])
        held.append(np.sort(np.array([number.setdefault(named[k], len(number)) for k in kept], np.int32)))
    post = model.posterior(votes)
    # features by how far the posteriors set them apart
    base = float(post.mean()) if len(post) else 0.1
    n, mass = np.zeros(len(number)), np.zeros(len(number))
    for h, p in zip(held, post, strict=True):
        n[h] += 1  # a text has each feature once
        mass[h] += p
    apart = np.abs(mass - base * n) / np.sqrt(np.maximum(n, 1) * max(base * (1 - base), 1e-6))
    names = list(number)
    chosen = sorted(np.flatnonzero(n >= 3).tolist(), key=lambda k: (-apart[k], names[k]))[:FEATURES]
    place = np.full(len(names), -1)
    place[chosen] = np.arange(len(chosen))
    x = np.zeros((len(texts), len(chosen)), np.float32)
    for i, h in enumerate(held):
        at = place[h]
        x[i, at[at >= 0]] = 1
    del held
    w, b = fit_logistic(x, post.astype(np.float32), ridge=0.1, steps=400)
    # words of the lexicons that the sample never shows still count
    weights = {names[k]: float(v) for k, v in zip(chosen, w, strict=True)}
    strongest = float(np.max(w)) if len(w) else 1.0
    for words in SEEDS.values():
        for word in words.split():
            weights.setdefault(word, strongest)
    known = len(y)
    totals = [x[at : min(at + ROWS, known)].astype(np.float64) @ w for at in range(0, known, ROWS)]
    slope, offset = fit_platt(np.concatenate(totals) + b, y) if known else (1.0, 0.0)
    return Scorer(weights, float(b), max(slope, 1e-3), offset)


def held_out(doc_id: Column) -> Column:
    """Rows whose labels are never learnt from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, pool: int = POOL) -> list:
    """(text, y) of the bounded samples: the labelled, not held-out ids of smallest hash, then those without a label (y null)."""
    known = labels.filter("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").cast("double").alias("y"))
    labelled = known.filter(~held_out(F.col("doc_id"))).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).filter("doc_id is not null")
    others = texts.select("doc_id").join(known.select("doc_id"), "doc_id", "left_anti").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(pool)
    chosen = labelled.unionByName(others.withColumn("y", F.lit(None).cast("double")))
    rows = texts.join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "y").agg(F.min_by("text", F.struct(F.xxhash64("text"), "text")).alias("text"))
    return rows.orderBy(F.col("y").isNull(), "doc_id").collect()


def pattern_counts(docs: DataFrame, voters: Voters) -> tuple[np.ndarray, np.ndarray]:
    """The patterns in which the documents vote and how often each occurs: counted in each task, summed over tasks."""
    told = docs.sparkSession.sparkContext.broadcast(voters)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tally: Counter = Counter()
        for batch in batches:
            tally.update("".join("-01"[v + 1] for v in told.value.votes(t, features_of(t))) for t in batch.column(0).to_pylist())
        yield pa.record_batch([pa.array(list(tally), pa.string()), pa.array(list(tally.values()), pa.int64())], names=["pattern", "n"])

    rows = docs.select(text_of().alias("text")).mapInArrow(run, "pattern string, n long").groupBy("pattern").agg(F.sum("n").alias("n")).orderBy("pattern").collect()
    votes = np.array([["-01".index(v) - 1 for v in r["pattern"]] for r in rows], np.int8).reshape(len(rows), len(voters.lexicons) + len(voters.patterns) + 1)
    return votes, np.array([r["n"] for r in rows], np.float64)


def give_back() -> None:
    """What this process has freed goes back to the system, where its C library can do that."""
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def fitted(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Scorer:
    """The scorer that all documents' votes and the bounded samples give."""
    rows = training_rows(docs, labels, sample)
    y = np.array([r["y"] for r in rows if r["y"] is not None])
    texts = [r["text"] for r in rows]
    del rows
    voters = make_voters(texts[: len(y)], y)
    scorer = train(texts, y, voters, LabelModel(*pattern_counts(docs, voters)))
    del texts
    give_back()
    return scorer


def scored(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row."""
    model = docs.sparkSession.sparkContext.broadcast(fitted(docs, labels, sample))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = model.value
        for batch in batches:
            yield pa.record_batch([batch.column(0), pa.array([scorer.score(t) for t in batch.column(1).to_pylist()], pa.float64())], names=["doc_id", "score"])

    got = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).mapInArrow(run, "doc_id long, score double")
    return got.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def keep_clean(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """The rows of docs, all columns, that are not rejected as toxic."""
    model = docs.sparkSession.sparkContext.broadcast(fitted(docs, labels, sample))
    width = len(docs.columns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = model.value
        for batch in batches:
            keep = pa.array([scorer.score(t or "") < THRESHOLD for t in batch.column(width).to_pylist()], pa.bool_())
            yield batch.filter(keep).select(list(range(width)))

    return docs.withColumn("__text", text_of()).mapInArrow(run, docs.schema)


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Score of every document."""
    return scored(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
