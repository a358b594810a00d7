"""Vector operators against brute force, and the pipeline's stages on hard rows."""

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from spanplan.llm import common, vectors

SCHEMA = "vec_id long, embedding array<float>, label int"


def vector_rows():
    rng = np.random.default_rng(4)
    rows = []
    centres = rng.normal(size=(6, 8))
    for i in range(300):
        v = centres[i % 6] + rng.normal(size=8) * (0.05 if i % 2 else 0.6)
        rows.append((i, [float(x) for x in v.astype(np.float32)], int(i % 3)))
    rows += [(400 + k, rows[k][1], rows[k][2]) for k in range(5)] + [(410, [2 * x for x in rows[7][1]], rows[7][2])]
    bad = [(500, None, 1), (501, [], 1), (502, [1.0, None] + [0.0] * 6, 1), (503, [float("nan")] * 8, 1), (504, [float("inf")] + [0.0] * 7, 1), (505, [0.0] * 8, 1), (506, rows[0][1], None), (507, [1.0, 2.0], 1), (600, [0.5] * 3, 2)]
    return rows + bad


@pytest.fixture(scope="module")
def rows(spark):
    return spark.createDataFrame(vector_rows(), SCHEMA)


def _usable(v):
    return v is not None and len(v) > 0 and all(x is not None and np.isfinite(x) for x in v)


@pytest.mark.parametrize(("shard_rows", "asked"), [(50, 1 << 20), (20, 2), (100_000, 1 << 20)])
def test_top_products(spark, rows, shard_rows, asked, monkeypatch):
    monkeypatch.setattr(vectors, "SAMPLED_IN_LEAF", 4)
    monkeypatch.setattr(vectors, "ASKED", asked)
    points = vectors.integer_vectors(rows)
    got = {}
    for r in vectors.top_products(points, F.col("vec_id") % 100 == 0, 10, shard_rows=shard_rows).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    ints = {i: np.floor(1024 * np.array(v, dtype=np.float32).astype(float)).astype(int) for i, v, _ in vector_rows() if _usable(v)}
    want = {}
    for q, v in ints.items():
        if q % 100 == 0:
            scored = [(-int(v @ w), i) for i, w in ints.items() if i != q and len(w) == len(v)]
            if scored:
                want[q] = [(i, -s) for s, i in sorted(scored)[:10]]
    assert got == want
    assert vectors.top_products(points.limit(0), F.col("vec_id") % 100 == 0).count() == 0


def test_tree_search_is_exhaustive_search():
    rng = np.random.default_rng(2)
    x, ids = rng.integers(-50, 50, (500, 6)).astype(float), rng.permutation(500)
    t = vectors.BoxTree(x, ids, leaf=7)
    for q in rng.integers(-50, 50, (20, 6)).astype(float):
        want = sorted(((-int(s), int(i)) for s, i in zip(x @ q, ids) if i != 3))[:10]
        assert t.best(q, 10, -np.inf, 3) == [(-s, i) for s, i in want]
        floor = -want[4][0]
        assert set(t.best(q, 10, floor, 3)) >= {(-s, i) for s, i in want[:5]}


def test_products_of_large_and_repeated_rows(spark):
    """Scores are exact where 64-bit and double arithmetic are not, and repeated ids have a defined result."""
    big = 1e9 + 1
    given = [(0, [1e15, 3.0, -1e15]), (1, [1e15, 1.0, 1e15]), (2, [1e15, 2.0, 1e15]), (100, [big, big, 1.0]), (3, [big, -big, 2.0]), (200, [2.0, 0.0, 0.0]), (200, [1.0, 0.0, 0.0]), (4, [0.5, 0.0, 0.0]), (4, [0.25, 0.0, 0.0]), (300, [1e30, 1.0, 0.0]), (5, [-1e30, 1.0, 0.0]), (None, [9.0, 9.0, 9.0])]
    rows = spark.createDataFrame([(i, v, 1) for i, v in given], "vec_id long, embedding array<double>, label int")
    ints = [(i, [int(np.floor(1024 * x)) for x in v]) for i, v in given if i is not None]
    asks = {}
    for i, v in ints:
        if i % 100 == 0:
            asks[i] = min(asks.get(i, v), v)
    clip = lambda s: max(-vectors.LONGEST, min(vectors.LONGEST, s))
    want = []
    for q, v in asks.items():
        scored = sorted((-clip(sum(a * b for a, b in zip(v, w))), i) for i, w in ints if i != q)
        want += [(q, r + 1, i, -s) for r, (s, i) in enumerate(scored[:4])]
    got = vectors.top_products(vectors.integer_vectors(rows), F.col("vec_id") % 100 == 0, 4)
    assert sorted(map(tuple, got.collect())) == sorted(want)


def _brute_links(given, least):
    """(vec_id, n_links, component, kept) of every row, rows apart."""
    parent, links = list(range(len(given))), [0] * len(given)

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    good = [(k, np.array(v, dtype=np.float32).astype(float), y) for k, (i, v, y) in enumerate(given) if i is not None and _usable(v) and y is not None and np.any(v)]
    for n, (i, a, y) in enumerate(good):
        for j, b, z in good[n + 1 :]:
            if y == z and len(a) == len(b) and a @ b / np.sqrt((a @ a) * (b @ b)) >= least:
                links[i] += 1
                links[j] += 1
                parent[max(find(i), find(j))] = min(find(i), find(j))
    low = {}
    for k, (i, *_) in enumerate(given):
        low[find(k)] = i if find(k) not in low else min(low[find(k)], i)
    return sorted(str((i, links[k], low[find(k)], i == low[find(k)])) for k, (i, *_) in enumerate(given))


def _links(frame, least, cell=8192):
    return sorted(str((r.vec_id, r.n_links, r.component_id, r.kept)) for r in vectors.range_links(frame, least, cell).collect())


@pytest.mark.parametrize(("cell", "unsplit", "block", "core"), [(8192, 64, 4096, 32), (10, 4, 4096, 2), (20, 8, 5, 4), (8, 4, 3, 1000)])
def test_range_links(spark, rows, cell, unsplit, block, core, monkeypatch):
    for name, value in (("UNSPLIT", unsplit), ("BLOCK", block), ("CORE", core), ("SPLIT_ROWS", 30), ("LEVELS", 5)):
        monkeypatch.setattr(vectors, name, value)
    assert _links(rows, 0.93, cell) == _brute_links(vector_rows(), 0.93)
    assert vectors.range_links(rows.limit(0)).count() == 0


@pytest.mark.parametrize("least", [0.5, 0.93, 0.999, -0.2])
def test_range_links_of_great_groups(spark, least, monkeypatch):
    """Tight and loose groups, some far larger than a cell, at several ranges."""
    for name, value in (("UNSPLIT", 8), ("BLOCK", 40), ("CORE", 4), ("SPLIT_ROWS", 100)):
        monkeypatch.setattr(vectors, name, value)
    rng = np.random.default_rng(9)
    centres, given = rng.normal(size=(4, 12)), []
    for i in range(420):
        c = 0 if i % 3 else i % 4
        spread = 0.02 if i % 3 == 1 else 0.12 if i % 3 == 2 else 0.5
        given.append((int(i), [float(x) for x in (centres[c] + spread * rng.normal(size=12)).astype(np.float32)], int(i % 2)))
    frame = spark.createDataFrame(given, SCHEMA).repartition(3)
    assert _links(frame, least, 16) == _brute_links(given, least)


def test_range_links_of_null_and_repeated_ids(spark):
    given = [(1, [1.0, 0.0], 1), (1, [0.0, 1.0], 1), (6, [1.0, 0.001], 1), (7, [0.001, 1.0], 1), (5, [0.0, 2.0], 1), (None, [1.0, 0.0], 1), (8, [1.0, 0.0], None), (9, None, 1), (None, None, None)]
    assert _links(spark.createDataFrame(given, SCHEMA), 0.93) == sorted(
        map(str, [(1, 1, 1, True), (1, 2, 1, True), (6, 1, 1, False), (7, 2, 1, False), (5, 2, 1, False), (None, 0, None, True), (8, 0, 8, True), (9, 0, 9, True), (None, 0, None, True)])
    )


def test_components(spark):
    rng = np.random.default_rng(8)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 400, (260, 2))] + [(k, k + 1) for k in range(1000, 1060)] + [(7, 7)]
    parent = {x: x for e in edges for x in e}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        p, q = find(a), find(b)
        parent[max(p, q)] = min(p, q)
    got = {r.node: r.component for r in common.components(spark.createDataFrame(edges, "a long, b long").repartition(7)).collect()}
    linked = {x for a, b in edges if a != b for x in (a, b)}
    assert got == {x: find(x) for x in linked}


def test_offsets(spark):
    cells = spark.range(5000).selectExpr("id % 3 AS p", "id * 7 AS at", "id % 5 AS n")
    rows = common.running_offsets(cells, ["p"], "at", "n", "start", fan=64).orderBy("p", "at").collect()
    before = {}
    for r in rows:
        assert r.start == before.get(r.p, 0)
        before[r.p] = before.get(r.p, 0) + r.n


def test_pipeline(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, kept = docs.columns, []
    for name, stage in corpus_pipeline.STAGES:
        docs = common.keep(stage(spark, docs, sf), name)
        kept.append(docs.count())
        if name != "pieces":
            assert docs.columns == columns
    assert 0 < kept[1] < kept[0] and kept[2] == kept[1]
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    assert all(labels.get(r.doc_id, 1) == 1 for r in docs.select("doc_id").distinct().collect())
    out = corpus_pipeline.run(spark, sf)
    assert sorted(map(str, out.select("doc_id", "piece_ids").collect())) == sorted(map(str, docs.select("doc_id", "piece_ids").collect()))


HARD = "doc_id long, text string, lang string, source string, n_chars long"


def hard_documents():
    long = "word " * 30_000
    return [(1, None, None, None, None), (None, "no id at all but some text", "en", "a", 5), (2, "", "", "", 0), (3, long, "en", "a", 1), (3, long, "en", "a", 1), (4, "plain words here " * 9, "en", None, 3), (None, "plain words here " * 9, "en", None, 3), (3, "another text of that id", "en", "b", 2)]


@pytest.mark.parametrize("stage", [s for s in corpus_pipeline.STAGES], ids=lambda s: s[0])
def test_stages_take_hard_rows(spark, sf, stage):
    from collections import Counter

    name, run = stage
    extra = ["1 AS size", "2 AS score", "3 AS band", "4 AS taken", "5 AS unit", "6 AS component_id", "7 AS row", "8 AS slots", "'x' AS piece_ids", "'y' AS text_key", "false AS stays"]
    given = hard_documents()
    wide = spark.createDataFrame(given, HARD).selectExpr("*", *extra)
    out = run(spark, wide, sf)
    got = Counter((r.doc_id, r.text, r.source) for r in out.collect())
    had = Counter((i, t, s) for i, t, _, s, _ in given)
    if name == "quality":
        assert out.columns == wide.columns and got <= had and got.total() >= 1
        # rows of one text share their fate
        assert all((t is None or any(k[1] == t for k in got)) == (got[i, t, s] == had[i, t, s]) for i, t, s in had if t is not None and any(k[1] == t for k in got))
    elif name == "near_duplicates":
        assert out.columns == wide.columns and got == Counter({k: 1 for k in had if k != (None, "plain words here " * 9, None)})
    elif name == "pii":
        assert out.columns == wide.columns and got == had
        assert {r.n_chars for r in out.where("text IS NULL").collect()} == {None} and {r.n_chars for r in out.where("text = ''").collect()} == {0}
    elif name == "mixture":
        assert out.columns == wide.columns and all(k in had and 1 <= n <= 3 * had[k] and (k[1] or "").split() for k, n in got.items())
    else:
        assert got == had and {len(r.piece_ids or ()) for r in out.where("text IS NULL OR text = ''").collect()} == {0}
    assert run(spark, spark.createDataFrame([], HARD), sf).count() == 0


def test_pipeline_by_plain_code(spark, sf):
    """The whole run against each stage written plainly: scores, word sets, one pattern's hits, words in order, and the library's pieces."""
    import regex
    import sentencepiece
    from test_text_operators import _brute_components, _plain_pseudonym, _plain_scores

    from spanplan.llm import mixture, pieces, pii

    rows = {r.doc_id: r for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    labels = [(r.doc_id, r.quality) for r in spark.read.parquet(f"{sf}/labels.parquet").collect()]
    score = _plain_scores([(i, r.text) for i, r in rows.items()], labels)
    good = {i: r for i, r in rows.items() if score[i] >= 0.5}
    groups = _brute_components([(i, r.text) for i, r in good.items()], 5, 80)
    left = {i: r for i, r in good.items() if groups[i][1] == i}
    pattern = regex.compile(pii.PATTERN)
    texts = {i: r.text if r.text is None else pattern.sub(lambda m: _plain_pseudonym(m[0], pii.DEMO_KEY), r.text) for i, r in left.items()}
    # the mix: sources by code point, documents of a source by the hash of id and size, a word a block (all sources are small here)
    size = {i: len([w for w in regex.split(rb"[\x20\x09-\x0D]+", (t or "").encode()) if w]) for i, t in texts.items()}
    frame = spark.createDataFrame([(i, n) for i, n in size.items()], "doc_id long, size long")
    key = {r.doc_id: r.k for r in frame.select("doc_id", F.xxhash64(F.lit(17), "doc_id", "size", F.lit(None).cast("long")).alias("k")).collect()}
    sources = sorted({r.source for r in left.values()}, key=lambda s: (s is None, (s or "").encode()))
    per = [sum(size[i] for i, r in left.items() if r.source == s) for s in sources]
    assert max(per) <= mixture.LEAST_BLOCKS
    used = [min(round(t), 3 * n) for t, n in zip(mixture.capped_targets(per, [(1, 2, 3)[k % 3] for k in range(len(per))]), per)]
    want = {}
    for s, n, u in zip(sources, per, used):
        cells = -(-sum(r.source == s for r in left.values()) // 200)
        at = 0
        for i in sorted((i for i, r in left.items() if r.source == s), key=lambda i: (key[i] % cells, key[i], i)):
            if size[i]:
                want[i] = u // n + (at < u % n)
                at += size[i]
    out = corpus_pipeline.run(spark, sf).collect()
    assert {i: sum(r.doc_id == i for r in out) for i in {r.doc_id for r in out}} == {i: n for i, n in want.items() if n}
    library = sentencepiece.SentencePieceProcessor(model_file=pieces.model_path())
    for r in out:
        ids = library.encode(texts[r.doc_id])
        assert list(r.piece_ids) == ids and r.text == library.decode(ids)
