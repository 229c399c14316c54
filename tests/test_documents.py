from minweave.queries import scenarios


def store(spark, tmp_path, **tables):
    for name, (rows, schema) in tables.items():
        spark.createDataFrame(rows, schema).write.parquet(f"{tmp_path}/{name}.parquet")
    return str(tmp_path)


def three(text):
    w = text.split(" ")
    return {tuple(w[i : i + 3]) for i in range(len(w) - 2)}


def test_benchmark_overlap_joins_only_known_shingles(spark, tmp_path):
    items = [(1, "a b c d e f"), (2, "a  b c é"), (3, "x y"), (None, "a b c")]
    docs = [(10, "zz a b c d e"), (10, "d e f zz"), (11, "a  b c é"), (12, None), (13, ""), (None, "a b c d e f"), (14, "a b c q q q")]
    path = store(spark, tmp_path, benchmark=(items, "item_id long, text string"), documents=(docs, "doc_id long, text string"))
    df = scenarios.doc_benchmark_overlap(spark, path)
    held = {}
    for d, t in docs:
        held.setdefault(d, set()).update(three(t) if t else ())
    want = {(d, i, len(s & three(t)), round(len(s & three(t)) / len(three(t)), 6)) for d, s in held.items() for i, t in items if i and three(t) and 2 * len(s & three(t)) >= len(three(t))}
    assert {tuple(r) for r in df.collect()} == want and len(want) == 3
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert "Generate" not in plan  # every shingle of every document was a row that the join shuffled


def test_equal_registers_are_paired_with_their_smallest_id(spark, tmp_path):
    long = " ".join(f"w{i}" for i in range(120))
    docs = [(i, long) for i in range(30)] + [(40, long + " more words here"), (41, long + " more words here"), (50, "nothing like it at all"), (51, "two words"), (52, None), (None, long)]
    path = store(spark, tmp_path, documents=(docs, "doc_id long, text string"))
    got = {(r["a"], r["b"]): r["matches"] for r in scenarios.doc_pairs_weighted_jaccard(spark, path).collect()}
    assert {p: m for p, m in got.items() if p[1] < 40} == {(0, i): 8 for i in range(1, 30)}  # 435 pairs before
    assert set(got) - {(0, i) for i in range(1, 30)} <= {(0, 40), (0, 41), (40, 41)} and any(p[1] == 41 for p in got)
