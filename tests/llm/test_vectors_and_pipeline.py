"""Searches against brute force, and the pipeline's stages."""

import numpy as np

import corpus_pipeline
from driftrange.llm import rotated_bits, va_file, vectors


def _table(spark, extra=()):
    r = np.random.default_rng(8)
    rows = [(int(i), r.normal(size=16).astype(np.float32).tolist(), 1) for i in range(400)]
    rows[7] = (7, rows[100][1], 1)  # a tie
    return rows, spark.createDataFrame([*rows, *extra], "vec_id long, embedding array<float>, score int")


ODD = [(1000, None, 1), (1001, [None] * 16, 1), (1002, [float("nan")] * 16, 1), (1003, [float("inf")] * 16, 1), (None, [1.0] * 16, 1), (1100, [], 1), (1004, [1.0, 2.0], 1), (300, None, 1)]


def test_rotated_bits_recall(spark):
    rows, df = _table(spark, ODD + [(1005, [0.0] * 16, 1)])
    got = rotated_bits.nearest(df).collect()
    ids, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], float)
    hits = 0
    for q in (0, 100, 200, 300):
        d = np.sqrt(((x - x[q]) ** 2).sum(axis=1))
        d[q] = np.inf
        want = np.lexsort((ids, d))[:10]
        own = sorted((r.rank, r.vec_id, r.score) for r in got if r.query_id == q)
        assert [r[0] for r in own] == list(range(1, 11))
        assert all(abs(s - d[v]) < 1e-12 for _, v, s in own)
        hits += len({v for _, v, _ in own} & set(want.tolist()))
    assert hits >= 36
    assert rotated_bits.nearest(df.limit(0)).count() == 0


def test_va_file_exact(spark):
    rows, df = _table(spark, ODD)
    ids, x = np.array([r[0] for r in rows]), np.floor(256 * np.array([r[1] for r in rows], float)).astype(int)
    got = va_file.top(df)
    for q in range(0, 400, 50):
        s = x @ x[q]
        s[q] = -(10**9)
        want = [(i + 1, int(ids[j]), int(s[j])) for i, j in enumerate(np.lexsort((ids, -s))[:5])]
        assert sorted((r.rank, r.vec_id, r.score) for r in got.filter(f"query_id = {q}").collect()) == want
    assert va_file.top(df.limit(0)).count() == 0


def test_pipeline(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    schema, kept = docs.schema, docs.count()
    from driftrange.llm.shared import staged

    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = staged(stage(spark, docs, sf), name)
        assert [(f.name, f.dataType) for f in docs.schema] == [(f.name, f.dataType) for f in schema]
        assert docs.count() <= kept
        kept = docs.count()
    assert kept > 0
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert packed.select("doc_id").distinct().count() == kept


def test_line_stage_takes_single_lines_and_short_texts(spark):
    """A paragraph among other neighbours, copies of a text of one line, and runs: only the first of each line stays."""
    passage = "one paragraph that many pages repeat word for word"
    texts = [(1, f"alpha\n{passage}\nbeta"), (2, f"gamma\n\n{passage}\n\ndelta"), (3, "a text of one line"), (4, "a text of one line"), (5, f"beta\n{passage}"), (6, None), (7, f"x\n{passage}\n{passage}\ny")]
    docs = spark.createDataFrame([(i, t, len(t or "")) for i, t in texts], "doc_id long, text string, n_chars long")
    got = {r.doc_id: (r.text, r.n_chars) for r in corpus_pipeline.line_stage(spark, docs, "").collect()}
    want = {1: texts[0][1], 2: "gamma\n\n\ndelta", 3: texts[2][1], 4: "", 5: "", 7: "x\ny"}
    assert got == {i: (t, len(t)) for i, t in want.items()} | {6: (None, None)}


def test_near_duplicates_choose_rows(spark):
    """A repeated row, null ids and two texts under one id: one row of each class stays, and its words reach the end."""
    from driftrange.llm.shared import staged

    say = lambda name, n=60: " ".join(f"{name}{i}" for i in range(n))
    rows = [(1, say("a")), (1, say("a")), (2, say("b")), (2, say("c")), (3, say("b") + " tail"), (None, say("d")), (None, say("d") + " tail"), (None, say("e")), (4, say("e")), (None, None), (5, ""), (5, "")]
    docs = staged(spark.createDataFrame(rows, "doc_id long, text string"), "chosen")
    near = staged(corpus_pipeline.near_duplicate_stage(spark, docs, ""), "near")
    assert near.columns == docs.columns
    got = sorted(map(tuple, near.collect()), key=str)
    assert sum(i is None and (t or "").startswith("d0") for i, t in got) == 1
    assert [r for r in got if not (r[1] or "").startswith("d0")] == sorted([(1, say("a")), (2, say("b")), (2, say("c")), (4, say("e")), (None, None), (5, ""), (5, "")], key=str)
    assert sorted(r.text or "" for r in corpus_pipeline.substring_stage(spark, near, "").collect()) == sorted(t or "" for _, t in got)


def _cell(method, k, parts=6):
    r = np.random.default_rng(4)
    x = r.normal(size=(2000 * parts, 64)).astype(np.float32)
    queries = r.normal(size=(600, 64)).astype(np.float32)
    cell = vectors._Cell(method, 64, k, [(7, np.arange(512) - 600, queries[:512]), (8, np.arange(512, 600) - 600, queries[512:])])
    for low in range(0, len(x), 2000):
        cell.meet(np.arange(low, low + 2000), x[low : low + 2000], method.index(x[low : low + 2000].astype(float)))
    return x.astype(float), queries.astype(float), list(cell.results())


def test_rotated_bits_compute_few_pairs_exactly(monkeypatch):
    """the codes leave few pairs of vectors without near neighbours to the exact distance."""
    pairs, exact = [], rotated_bits.exact
    monkeypatch.setattr(rotated_bits, "exact", lambda q, x: pairs.append(len(q)) or exact(q, x))
    x, queries, found = _cell(rotated_bits, 10)
    assert sum(pairs) < 0.03 * len(x) * len(queries)
    hits = 0
    for number, own, at, ids, scores in found:
        for j in range(len(own)):
            d = np.sqrt(((x - queries[j + (number - 7) * 512]) ** 2).sum(axis=1))
            hits += len({*np.argsort(d)[:10]} & {*ids[at == j]})
            assert (d[ids[at == j]] == scores[at == j]).all()
    assert hits >= 0.98 * 10 * len(queries)


def test_search_on_a_grid_equals_brute_force(spark, monkeypatch):
    """several columns and rows, two lengths of vectors, doubles, repeated rows, far outliers and ids that queries share."""
    monkeypatch.setattr(vectors, "COLUMN_BYTES", 2000)
    monkeypatch.setattr(vectors, "QUERY_BYTES", 500)
    r = np.random.default_rng(9)
    rows = [(i, (r.normal(size=5 if i % 3 else 8) * (1e5 if i == 77 else 1)).tolist()) for i in range(700)]
    rows += [(40, rows[40][1]), (41, rows[20][1]), (20, [9.0] * 5), (60, [0.0] * 8)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(5)
    assert min(vectors.grid(8 * 4200, 8 * 210, 4000, 4)) > 1
    for found, k, zero, score, sign in (
        (rotated_bits.nearest(df, 20, 6), 6, False, lambda q, x: float(np.sqrt(((np.array(x) - q) ** 2).sum())), 1),
        (va_file.top(df, 20, 6), 6, True, lambda q, x: int((np.floor(256.0 * np.array(x)) * np.floor(256.0 * np.array(q))).sum()), -1),
    ):
        part = [(i, x) for i, x in rows if zero or any(x)]
        want = []
        for q in {i for i, _ in part if i % 20 == 0}:
            asked = min(x for i, x in part if i == q)
            best = sorted((sign * score(asked, x), i) for i, x in part if i != q and len(x) == len(asked))[:k]
            want += [(q, n + 1, i, sign * s) for n, (s, i) in enumerate(best)]
        assert sorted(map(tuple, found.collect())) == sorted(want)


def test_searches_broadcast_nothing(spark):
    """blocks of queries, copied to many cells, are small by Spark's estimate and must not pass through the driver for it."""
    _, df = _table(spark)
    for found in (va_file.top(df), rotated_bits.nearest(df)):
        found.collect()
        assert "Broadcast" not in found._jdf.queryExecution().executedPlan().toString()


def test_searches_of_6_gb_fit_the_disk():
    """of 23 million rows of 64 dimensions, what the grid copies and the cells return is under four times the input."""
    n, dim = 23_000_000, 64
    for method, modulus, k in ((va_file, 50, 5), (rotated_bits, 100, 10)):
        asked, found = n // modulus, 20 * k * (n // modulus)
        across, down = vectors.grid(8 * n * dim, 8 * asked * dim, found, 600)
        row = 8 + 4 * dim + len(method.index(np.ones((1000, dim)))) / 1000
        assert down * n * row + across * (asked * (8 + 4 * dim) + 2 * found) < 4 * n * 4 * dim


def test_va_file_cells_hold_queries_once():
    """preparing a cell takes less than its queries as doubles, by which the grid counts them."""
    import tracemalloc

    r = np.random.default_rng(3)
    held = [(i, np.arange(512), r.normal(size=(512, 64)).astype(np.float32)) for i in range(40)]
    tracemalloc.start()
    vectors._Cell(va_file, 64, 5, held)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 40 * 512 * 64 * 8


def test_va_file_merges_in_parts(monkeypatch):
    """hits of some queries at a time."""
    monkeypatch.setattr(vectors, "_SETTLED", 70)
    monkeypatch.setattr(vectors, "_WAITING", 100)
    x, queries, found = _cell(va_file, 5)
    x, queries = np.floor(256 * x), np.floor(256 * queries)
    assert sum(len(own) for _, own, *_ in found) == len(queries)
    for number, own, at, ids, scores in found:
        for j in range(len(own)):
            s = x @ queries[j + (number - 7) * 512]
            want = np.lexsort((np.arange(len(x)), -s))[:5]
            assert ids[at == j].tolist() == want.tolist() and (scores[at == j] == s[want]).all()


def test_searches_take_small_batches(spark, monkeypatch):
    """only while cells run, whatever the session says."""
    key, seen, staged = "spark.sql.execution.arrow.maxBytesPerBatch", [], vectors.staged
    monkeypatch.setattr(vectors, "staged", lambda df, name: seen.append(spark.conf.get(key)) or staged(df, name))
    before = spark.conf.get(key)
    try:
        for said, used in ((before, str(vectors._BATCH_BYTES)), ("1m", "1m"), ("16m", str(vectors._BATCH_BYTES))):
            spark.conf.set(key, said)
            va_file.top(_table(spark)[1])
            assert spark.conf.get(key) == said and seen.pop() == used
    finally:
        spark.conf.set(key, before)
