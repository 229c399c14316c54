import corpus_pipeline

SF = "/root/testdata/sf0.001"


def test_stages(spark, docs):
    now = docs
    sizes = [now.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        now = stage(spark, now, SF)
        assert now.columns == docs.columns, name
        now = spark.createDataFrame(now.collect(), docs.schema)
        sizes.append(now.count())
    assert sizes[0] >= sizes[1] == sizes[2] >= sizes[3] == sizes[4]
    assert now.filter("n_chars <> coalesce(length(text), 0)").count() == 0
    packed = corpus_pipeline.STAGES[-1][1](spark, now, SF)
    assert {r["doc_id"] for r in packed.select("doc_id").collect()} == {r["doc_id"] for r in now.select("doc_id").collect()}


def test_stages_take_odd_rows(spark, odd, none):
    for table in (odd, none):
        for name, stage in corpus_pipeline.STAGES[:-1]:
            got = stage(spark, table, SF)
            assert got.columns == table.columns, name
            got.collect()


def test_near_dedup_keeps_different_texts_of_one_id(spark):
    long = " ".join(f"word{i}" for i in range(60))
    rows = [(1, long), (1, "quite another text that nobody else has"), (2, long + " more"), (3, None), (4, ""), (None, "a text without an id, all alone"), (5, "x y z"), (5, "x y z")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = corpus_pipeline.near_dedup(spark, docs, SF).collect()
    assert sorted(((r["doc_id"] or 0, r["text"] or "") for r in got)) == sorted([(1, rows[0][1]), (1, rows[1][1]), (3, ""), (0, rows[5][1]), (5, "x y z")])


def test_run_is_the_stages_in_turn(spark):
    got = corpus_pipeline.run(spark, SF)
    now = spark.read.parquet(f"{SF}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        now = spark.createDataFrame(stage(spark, now, SF).collect(), now.schema)
    want = corpus_pipeline.STAGES[-1][1](spark, now, SF)
    same = ["doc_id", "piece", "start", "length", "ids_crc32"]
    assert got.select(same).exceptAll(want.select(same)).count() == 0 and got.count() == want.count()


def test_near_copies_of_the_pipeline_are_caught(spark):
    """Of all pairs at 0.8 or more by brute force, the stage leaves at most one text each."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = {r["doc_id"]: (r["text"] or "").lower().split() for r in corpus_pipeline.near_dedup(spark, docs, SF).select("doc_id", "text").collect()}
    sets = {d: {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for d, w in kept.items()}
    left = [(a, b) for a in sets for b in sets if a < b and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]
    assert not left


def test_near_dedup_goes_through_fingerprints(spark, monkeypatch):
    """Texts whose fingerprints are within 3 bits are one group, also where their five-word sets are apart; so are both links in a row."""
    from minweave.llm import simhash_dedup

    words = [f"w{i}" for i in range(400)]
    base = " ".join(words)
    spread = " ".join(w if i % 5 else f"x{i}" for i, w in enumerate(words))  # no five-word shingle in common
    fp = {base: 5, spread: 6, spread + " more": 0x0F0F0F0F0F0F0F0F}
    monkeypatch.setattr(simhash_dedup, "fingerprints", lambda df, id_col, text_col, n: df.select("*").rdd.map(lambda r: (r[id_col], fp.get(r[text_col], 0x70F0F0F0F0F0F0F0))).toDF("doc_id long, fp long"))
    docs = spark.createDataFrame([(1, base), (2, spread), (3, spread + " more"), (4, "something else entirely is here")], "doc_id long, text string")
    assert {r["doc_id"] for r in corpus_pipeline.near_dedup(spark, docs, SF).collect()} == {1, 4}
