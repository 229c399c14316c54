import re

import corpus_pipeline
from minweave.llm import near_copies

SF = "/root/testdata/sf0.001"


def brute(rows):
    """Smallest id of each group over all pairs of exact five-word sets."""
    sets = {}
    for d, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t))
        sets[d] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()
    ids = sorted(sets)
    root = {d: d for d in ids}
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            x, y = sets[a], sets[b]
            if (not x and not y) or (x and y and 5 * len(x & y) >= 4 * len(x | y)):
                low, high = sorted((root[a], root[b]))
                root = {d: low if r == high else r for d, r in root.items()}
    return root


def brute_pairs(rows):
    """All pairs of exact five-word sets at 0.8 or more."""
    sets = {d: near_copies.shingles(t) for d, t in rows}
    sets = {d: set(x.tolist()) for d, x in sets.items()}
    ids = sorted(sets)
    return {(a, b) for i, a in enumerate(ids) for b in ids[i + 1 :] if sets[a] == sets[b] or 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b])}


def edits(words, n, step=40):
    """Copies of a text that differ in one word each."""
    return [" ".join(words[:k] + ["changed%d" % k] + words[k + 1 :]) for k in range(5, 5 + n * step, step)]


def test_near_copies_brute_force(docs):
    rows = [(r["doc_id"], r["text"] or "") for r in docs.select("doc_id", "text").collect()]
    got = {r["doc_id"]: r["component_id"] for r in near_copies.near_copies(docs).collect()}
    assert got == brute(rows)


def test_stage_drops_an_edited_copy(spark):
    words = ["w%d" % i for i in range(90)]
    rows = [(1, " ".join(words)), *enumerate(edits(words, 2), 2), (4, " ".join(words[:40]) + " other"), (5, "Two words"), (6, "two  WORDS")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r["doc_id"] for r in corpus_pipeline.near_dedup(spark, df, SF).collect()} == {1, 4, 5}


def test_large_groups_use_every_route(spark, monkeypatch):
    monkeypatch.setattr(near_copies, "BLOCK", 4)
    words = ["w%d" % i for i in range(120)]
    texts = edits(words, 28, 4)
    for k in range(0, 40, 2):  # a chain: neighbours are alike, the ends are not
        texts.append(" ".join(words[k:] + ["more%d" % i for i in range(k)]))
    rows = list(enumerate(texts))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for most in (2, 6, 100):
        monkeypatch.setattr(near_copies, "PAIRS_UP_TO", most)
        got = {r["doc_id"]: r["component_id"] for r in near_copies.near_copies(df).collect()}
        assert got == brute(rows)


def test_near_copies_odd(odd, none):
    got = near_copies.near_copies(odd).collect()
    assert len(got) == odd.count()
    assert {r["component_id"] for r in got if r["doc_id"] in (0, 2)} == {0}
    assert near_copies.near_copies(none).count() == 0


def test_all_pairs_are_reported(spark):
    df = spark.read.parquet(f"{SF}/documents.parquet")
    want = brute_pairs([(r["doc_id"], r["text"] or "") for r in df.collect()])
    assert {tuple(r) for r in near_copies.similar_pairs(df).select("a", "b").collect()} == want
    short = spark.createDataFrame([(1, "Two words"), (2, "two  WORDS"), (3, ""), (4, None), (5, "two")], "doc_id long, text string")
    assert {tuple(r) for r in near_copies.similar_pairs(short).collect()} == {(1, 2), (3, 4)}
