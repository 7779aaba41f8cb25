"""Queries do the whole job: inputs larger than what they once were cut to, held against brute force."""

from itertools import combinations

import numpy as np

from pagesections.plans import catalog


def run(spark, name, at):
    return catalog.queries()[name](spark, str(at)).collect()


def test_embedding_inter_takes_all_vectors(spark, tmp_path):
    rng = np.random.default_rng(4)
    v = rng.normal(size=(150, 8)) + np.linspace(0, 3, 150)[:, None]
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    rows = [(i, i // 149, x.tolist()) for i, x in enumerate(v)]  # label 1 has one vector and so no pair
    spark.createDataFrame(rows, "vec_id long, label int, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    w = v[:149].astype(np.float32).astype(float)
    want = np.mean([1 - w[i] @ w[j] for i, j in combinations(range(149), 2)])
    assert [(r.label, round(r.inter_record, 5)) for r in run(spark, "q_embedding_inter", tmp_path)] == [(0, round(float(want), 5))]


def test_cliques_k3_take_all_suppliers(spark, tmp_path):
    rows = [(i, (i // 10) % 9) for i in range(200)]  # nations 0 to 8 in every band, 6 to 8 by suppliers from 60 on alone
    spark.createDataFrame(rows, "s_suppkey long, s_nationkey int").write.parquet(str(tmp_path / "supplier.parquet"))
    assert sorted(map(tuple, run(spark, "q_cliques_k3", tmp_path))) == list(combinations(range(9), 3))


def test_merge_k_takes_long_conversations(spark, tmp_path):
    import duckdb

    roles = ["user", "assistant", "system", "tool", "assistant"]
    rows = [(c, i, roles[(i * i + c) % 5], f"t{i}") for c, n in ((1, 25), (2, 31), (3, 5)) for i in range(n)]
    spark.createDataFrame(rows, "conv_id long, turn int, role string, text string").coalesce(1).write.parquet(str(tmp_path / "conversations.parquet"))
    d = duckdb.connect()
    d.sql(f"create view conversations as select * from '{tmp_path}/conversations.parquet/*.parquet'")
    want = sorted(d.sql(catalog.oracle_sql()["q_merge_k"]).fetchall())
    got = sorted((r.ck, r.k, r.cohesion) for r in run(spark, "q_merge_k", tmp_path))
    assert len(got) == 3 and [g[:2] for g in got] == [w[:2] for w in want]
    assert all(abs(g[2] - w[2]) < 2e-6 for g, w in zip(got, want))


def _flat(kinds):
    """A page with one line a paragraph; kind 1 is a link."""
    from pagesections.operators.page import Page

    return Page(1, "<html><body>" + "".join(f"<p><a href=/x>l{i}</a></p>" if k else f"<p>t{i}</p>" for i, k in enumerate(kinds)) + "</body></html>")


TWENTY = [1, 0, 0, 1, 1, 1, 0, 1, 0, 0, 0, 0, 1, 0, 1, 1, 0, 1, 1, 0]


def test_merges_of_long_sections_try_every_k():
    from pagesections.operators import granularity
    from pagesections.operators.page import Section
    from pagesections.operators.partition import merged

    p = _flat(TWENTY * 3)
    pieces = [(i, i) for i in range(60)]
    worth = {k: p.cohesion(merged(pieces, k)) for k in range(1, 61)}
    assert max(worth, key=lambda k: (round(worth[k], 9), -k)) == 20
    got = granularity.best_merge(p, Section(0, 59, list(pieces), seps=frozenset({"p"})))
    assert got.records == [(0, 19), (20, 39), (40, 59)] and got.seps == {"p*20"}


def test_records_of_more_than_six_subtrees():
    from pagesections.operators.partition import choose

    p = _flat([1, 0, 0, 0, 0, 0, 0, 0] * 3)
    assert choose(p, 0, 23) == ([(0, 7), (8, 15), (16, 23)], "p*8")


def test_patterns_of_records_longer_than_forty_lines():
    from pagesections.operators import patterns
    from pagesections.operators.page import Page

    record = "<div class=r><h3>h</h3>" + "".join(f"<p>t{i}</p>" for i in range(49)) + "</div>"
    p = Page(1, f"<html><body>{record * 4}</body></html>")
    assert [s.records for s in patterns.mine(p)] == [[(0, 49), (50, 99), (100, 149), (150, 199)]]


def test_mutual_best_goes_on_until_nothing_is_left(spark):
    from pagesections.operators import matching

    n = 53  # each pair frees the next one, one a round
    rows = [("x", i, i, 1 - 0.01 * i) for i in range(n)] + [("x", i + 1, i, 0.995 - 0.01 * i) for i in range(n - 1)]
    got = matching.mutual_best(spark.createDataFrame(rows, "k string, a int, b int, score double").coalesce(1), 0.1, ["k"])
    assert sorted((r.a, r.b) for r in got.collect()) == [(i, i) for i in range(n)]


def test_queries_cover_all_engines_and_pages(spark, small, sf):
    q = catalog.queries()
    for name in ("wl_stream_pages", "q_stream_samples", "q_sections_json"):
        assert q[name](spark, small).select("engine").distinct().count() == 119, name
    pages = {r.page_id for r in spark.read.parquet(f"{sf}/pages.parquet").select("page_id").collect()}
    for name in ("wl_pages_templates", "wl_pages_hosts"):
        rows = q[name](spark, sf).collect()
        assert {r.page_id for r in rows} == pages and len(rows) == len(pages), name


def test_large_sections_are_compared_by_a_join(spark, sf):
    from pyspark.sql import functions as F

    from pagesections.plans import kernels

    few = kernels.measures(spark, sf).orderBy("ck").collect()
    many = kernels.measures(spark, sf, most=5).orderBy("ck").collect()  # most customers have more orders
    assert [r.ck for r in few] == [r.ck for r in many] and sum(r.n_records > 5 for r in few) > 100
    for a, b in zip(few, many):
        assert abs(a.inter - b.inter) < 1e-9 and abs(a.diversity - b.diversity) < 1e-9
    rows = [(1, [(i % 3, 10 * (i % 5), [f"a{i % 2}"])] * (1 + i % 4)) for i in range(40)] + [(2, [(1, 0, ["b"])])] * 3
    one = spark.createDataFrame(rows, "ck long, record array<struct<type int, x int, attrs array<string>>>")
    got = {r.ck: r.inter for r in kernels.inter_of_large(one.withColumn("f", kernels.D.record_features(F.col("record")))).collect()}
    fs = [kernels.D.block_features(x) for _, x in rows[:40]]
    d = [sum(kernels.D.block_distances(a, b)) / 4 for a, b in combinations(fs, 2)]
    assert abs(got[1] - sum(d) / len(d)) < 1e-9 and got[2] == 0
    in_row = one.groupBy("ck").agg(F.collect_list("record").alias("rs")).select("ck", kernels.D.inter_record_distance(F.col("rs")).alias("d"))
    assert all(abs(got[r.ck] - r.d) < 1e-9 for r in in_row.collect())


def test_column_distances_equal_the_plain_ones_on_wide_and_varied_blocks(spark):
    import random

    from pagesections.functions import distances as D

    rng = random.Random(8)
    block = lambda: [(rng.randrange(1, 9), rng.choice([0, 3, 5, 800, 1200, 5000]), sorted({f"a{rng.randrange(9000)}" if rng.random() < 0.5 else "b" for _ in range(2)})) for _ in range(rng.randrange(1, 9))]
    pairs = [([(1, 0, ["x"]), (1, 800, ["x"]), (1, 0, ["x"])], [(1, 0, ["x"]), (1, 1200, ["x"]), (1, 5, ["x"])])] + [(block(), block()) for _ in range(60)]
    line = "array<struct<type int, x int, attrs array<string>>>"
    df = spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(pairs)], f"i int, a {line}, b {line}")
    f = (D.block_type_distance, D.block_shape_distance, D.block_pos_distance, D.block_attr_distance)
    for r in df.select("i", *[g(df.a, df.b).alias(f"d{k}") for k, g in enumerate(f)]).collect():
        a, b = pairs[r.i]
        want = D.block_distances(D.block_features(a), D.block_features(b))
        assert all(abs(x - y) < 1e-9 for x, y in zip(r[1:], want)), (a, b)


def test_references_cut_off_stay_as_they_stand(spark, tmp_path):
    import duckdb

    heads = ["a &amp; b &middot; &quot;c&quot;", "cut &amp", "cut &quo", "&&&amp", "x&ampy; z", "q&quot r &amp;quot;"]
    rows = [(i, "http://h/p", f"<html><head><title>t</title></head><body><h1 class=x>{h}</h1><p>text</p></body></html>") for i, h in enumerate(heads)]
    spark.createDataFrame(rows, "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    d = duckdb.connect()
    d.sql(f"create view pages as select * from '{tmp_path}/pages.parquet/*.parquet'")
    want = d.sql(catalog.oracle_sql()["q_rendered_titles"]).fetchall()
    assert sorted((r.page_id, r.heading) for r in run(spark, "q_rendered_titles", tmp_path)) == sorted(want)


def test_marker_votes_count_pages_without_pairing_them(spark):
    import random

    from pyspark.sql import functions as F

    from pagesections.config import Config
    from pagesections.operators import markers as M

    rng = random.Random(3)
    rows = []
    for page in range(24):
        at = 0
        for n in range(rng.randrange(3, 12)):
            at += rng.randrange(1, 3)
            rows.append((f"e{page % 2}", page, n, rng.choice(["a", "b", "b", "", None]), rng.choice(["p", "b"]), [at, n % 3]))
    lines = spark.createDataFrame(rows, "engine string, page_id long, line_no int, clean string, c_sig string, skips array<int>").coalesce(1)
    for c in (Config(), Config(min_pairs=5), Config(exact_path=True)):
        want = M.tentative_markers(M.match_pairs(lines, c), c).collect()
        assert want and sorted(map(tuple, M.marker_votes(lines, c).collect())) == sorted(map(tuple, want))
    # 30,000 pages alike would make 450 million pairs
    many = spark.range(30_000).select(F.lit("e").alias("engine"), F.col("id").alias("page_id"), F.explode(F.sequence(F.lit(0), F.lit(1))).alias("line_no"))
    many = many.select("engine", "page_id", "line_no", F.lit("t").alias("clean"), F.lit("p").alias("c_sig"), F.array("line_no").alias("skips"))
    assert tuple(M.marker_votes(many).agg(F.count("*"), F.min("votes"), F.max("votes")).first()) == (60_000, 29_999, 29_999)
