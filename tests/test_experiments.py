"""Queries that SQL cannot express, against plain Python: the scorer, the stages, every baseline and variant."""

import json
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from pagesections.config import VARIANTS, Config
from pagesections.functions import treedist
from pagesections.functions.treedist import tree_distance
from pagesections.operators import accuracy as A
from pagesections.operators import induce as I
from pagesections.operators import markers as M
from pagesections.operators import matching, patterns
from pagesections.operators import rules as R
from pagesections.operators.page import Page
from pagesections.plans import catalog, experiments as X, more_queries, pipeline, workloads

Q = catalog.queries()
#: Every query without SQL, and the test here that holds its values.
HELD = {
    "test_tables": "wl_t1_all wl_t2_multi wl_t3_records wl_robustness q_extract_sections q_extract_records q_sections_json wl_error_causes wl_hidden",
    "test_variants": "wl_ablation v_strict_partial v_join_across v_shared_rights " + " ".join([*(n for n in VARIANTS if n != "full"), "v_pairing_ring v_pairing_anchor v_pattern_type_only v_topdown_trees v_graded_attrs v_keep_cliques"]),
    "test_stages": "q_pattern_sections q_marker_sections q_final_sections q_models q_family_type1 q_page_lines wl_cost",
    "test_grids_need_granularity": "wl_granularity",
    "test_pages": "q_line_types wl_pages_templates wl_pages_hosts q_sample_pages",
    "test_others": "bl_brute_force wl_marker_share wl_parameter_w wl_timing q_stable_match q_sample_by q_approx_aggregates",
    "test_queries.test_streams_equal_batches": "wl_stream_pages",
}


def test_every_query_is_held():
    assert sorted(" ".join(HELD.values()).split()) == sorted(set(Q) - set(catalog.oracle_sql()))


@pytest.fixture(scope="module")
def gallery(spark, sf):
    """engine -> its pages, by id."""
    out = defaultdict(list)
    for r in X.pages(spark, sf).orderBy("page_id").collect():
        out[int(r.engine)].append(r)
    return out


@pytest.fixture(scope="module")
def gold(spark, sf):
    out = defaultdict(lambda: defaultdict(list))
    for r in workloads.gold_records(spark, sf).collect():
        out[r.engine, r.query][r.section_ix].append(r.content)
    return out


def page_of(r, c=Config()):
    return Page(r.page_id, r.html, r.query_terms, c)


def plain_extraction(gallery, c=Config(), engines=range(119)):
    """(engine, query) -> list of (section, contents), by the plain functions alone."""
    out = {}
    for e in engines:
        model = I.induce_pages([page_of(r, c) for r in gallery[e] if r.split == "sample"], c)
        for r in gallery[e]:
            p = page_of(r, c)
            found = [s for s in R.extract(p, json.loads(json.dumps({k: model[k] for k in ("rules", "families", "stops")}))) if len(s.records) >= c.min_records]
            out[e, r.query] = [(s, [" ".join(x.text for x in p.lines[a : b + 1]) for a, b in s.records]) for s in found]
    return out


def plain_verdicts(found, gold, strict=False, share=0.6):
    """(engine, query) -> [(true contents or None, extracted contents or None, verdict)], one to one by shared records."""
    out = {}
    for page in found:
        true, got = dict(sorted(gold[page].items())), dict(enumerate(c for _, c in found[page]))
        shared = {(i, j): len(set(a) & set(b)) for i, a in true.items() for j, b in got.items() if set(a) & set(b)}
        best_i = {i: min((k for k in shared if k[0] == i), key=lambda k: (-shared[k], k[1])) for i in {k[0] for k in shared}}
        best_j = {j: min((k for k in shared if k[1] == j), key=lambda k: (-shared[k], k[0])) for j in {k[1] for k in shared}}
        pair = {i: k[1] for i, k in best_i.items() if best_j[k[1]] == k}
        rows = []
        for i, a in true.items():
            j = pair.get(i)
            n = shared[i, j] if j is not None else 0
            perfect = j is not None and n == len(a) == len(got[j])
            partial = j is not None and not perfect and n > share * len(a) and not (strict and n == len(a))
            rows.append((a, got[j] if j is not None else None, "perfect" if perfect else "partial" if partial else "wrong", n))
        rows += [(None, b, "false", 0) for j, b in got.items() if j not in pair.values()]
        out[page] = rows
    return out


def counts(verdicts, pages):
    rows = [r for p in pages if p in verdicts for r in verdicts[p]]
    n = Counter(v for _, _, v, _ in rows)
    return sum(a is not None for a, *_ in rows), sum(b is not None for _, b, *_ in rows), n["perfect"], n["partial"]


def table(rows):
    return {r["split"]: (r["actual"], r["extracted"], r["perfect"], r["partial"]) for r in rows}


def by_split(verdicts, keep=lambda p: True):
    pages = [p for p in verdicts if keep(p)]
    return {"sample": counts(verdicts, [p for p in pages if p[1] < 5]), "test": counts(verdicts, [p for p in pages if p[1] >= 5]), "Total": counts(verdicts, pages)}


@pytest.fixture(scope="module")
def full(gallery, gold):
    found = plain_extraction(gallery)
    return found, plain_verdicts(found, gold)


def test_tables(spark, sf, full, gold, monkeypatch):
    found, judged = full
    made, run = {}, X.extracted
    monkeypatch.setattr(X, "extracted", lambda spark, sf, c=Config(): made[c] if c in made else made.setdefault(c, run(spark, sf, c)))  # the queries share one extraction a config
    assert table(Q["wl_t1_all"](spark, sf).collect()) == by_split(judged)
    assert by_split(judged)["Total"] == (2582, 2585, 2483, 99)
    t2 = Q["wl_t2_multi"](spark, sf).collect()
    assert table(t2) == by_split(judged, lambda p: p[0] < 38)
    t3 = {r["split"]: (r["actual"], r["extracted"], r["correct"]) for r in Q["wl_t3_records"](spark, sf).collect()}
    for split, keep in (("sample", lambda q: q < 5), ("test", lambda q: q >= 5), ("Total", lambda q: True)):
        rows = [r for p, rs in judged.items() if keep(p[1]) for r in rs if r[2] in ("perfect", "partial")]
        assert t3[split] == (sum(len(a) for a, *_ in rows), sum(len(b) for _, b, *_ in rows), sum(n for *_, n in rows))
    s = by_split(judged)
    rates = {k: (v[2] / v[0], (v[2] + v[3]) / v[0], v[2] / v[1], (v[2] + v[3]) / v[1]) for k, v in s.items()}
    gap = Q["wl_robustness"](spark, sf).first()
    assert list(gap) == pytest.approx([100 * (a - b) for a, b in zip(rates["sample"], rates["test"])], abs=1e-4)
    # what is extracted, row by row
    sections = {(r.engine, r.query, r.section_no): (r.n_records, r.origin) for r in Q["q_extract_sections"](spark, sf).collect()}
    assert sections == {(*p, i): (len(c), x.origin) for p, ss in found.items() for i, (x, c) in enumerate(ss)}
    records = {(r.engine, r.query, r.section_no, r.record_no): r.content for r in Q["q_extract_records"](spark, sf).collect()}
    assert records == {(*p, i, k): t for p, ss in found.items() for i, (_, c) in enumerate(ss) for k, t in enumerate(c)}
    pages = {(r.engine, r.query): json.loads(r.sections) for r in Q["q_sections_json"](spark, sf).collect()}
    assert {p: [len(x["records"]) for x in v] for p, v in pages.items()} == {p: [len(c) for _, c in ss] for p, ss in found.items() if ss}
    # causes of errors
    true = {p: {c for s in g.values() for c in s} for p, g in gold.items()}
    want = Counter()
    for p, rows in judged.items():
        for a, b, v, n in rows:
            if a is None:
                want["records of another section" if set(b) & true.get(p, set()) else "no true record"] += 1
            elif b is None:
                want["section not found"] += 1
            elif v == "partial":
                want["partly right, with false records" if len(b) > n else "partly right, records missing"] += 1
    assert {r.cause: r.n for r in Q["wl_error_causes"](spark, sf).collect()} == dict(want)
    # sections that no sample page shows
    header = {(r.engine, r.query, r.section_ix): r.header for r in workloads.gold_sections(spark, sf).collect()}
    seen = {(e, h) for (e, q, _), h in header.items() if q < 5}
    hidden = {k for k, h in header.items() if k[0] < 38 and k[0] % 3 == 0 and k[1] >= 5 and (k[0], h) not in seen}
    rows = [r for p, rs in judged.items() for i, r in enumerate(r for r in rs if r[0] is not None) if (*p, i) in hidden]
    got = {r.variant: r for r in Q["wl_hidden"](spark, sf).collect()}
    n = Counter(v for _, _, v, _ in rows)
    assert (got["full"].hidden, got["full"].perfect, got["full"].partial, got["full"].met) == (len(hidden), n["perfect"], n["partial"], sum(b is not None for _, b, *_ in rows))
    assert got["bl_no_family"].hidden == len(hidden) == 52 and got["bl_no_family"].met == 0


#: Engines on which every variant is run: both kinds, all markups.
SOME = [0, 1, 4, 9, 12, 23, 37, 38, 45, 52, 58, 61]
CHANGES = {n: v for n, v in VARIANTS.items() if n != "full"} | {
    "v_pairing_ring": {"pairing": "ring"}, "v_pairing_anchor": {"pairing": "anchor"}, "v_pattern_type_only": {"pattern_key": "type"}, "v_topdown_trees": {"tree": "topdown"},
    "v_graded_attrs": {"attr_graded": True}, "v_keep_cliques": {"clique_overlap": "keep"}, "v_strict_partial": {"partial_rule": "strict"}, "v_join_across": {"join_across_markers": True}, "v_shared_rights": {"family_rights": "shared"},
}


@pytest.fixture(scope="module")
def plain_variants(gallery, gold):
    out = {}
    for name, change in ({"full": {}} | CHANGES).items():
        c = Config().but(**change)
        out[name] = by_split(plain_verdicts(plain_extraction(gallery, c, SOME), gold, c.partial_rule == "strict"))
    return out


@pytest.mark.parametrize("name", sorted(CHANGES))
def test_variants(spark, sf, plain_variants, name, monkeypatch):
    pages, gold = X.pages, workloads.gold_records
    monkeypatch.setattr(X, "pages", lambda *a: pages(*a).where(F.col("engine").cast("int").isin(SOME)))
    monkeypatch.setattr(workloads, "gold_records", lambda *a: gold(*a).where(F.col("engine").isin(SOME)))
    rows = Q[name](spark, sf).collect()
    assert table(rows) == plain_variants[name] and {r["variant"] for r in rows} == {name}


def test_parts_that_are_left_out_cost(plain_variants):
    full = plain_variants["full"]["Total"]
    for name in ("bl_single_section", "bl_patterns_only", "bl_markers_only", "bl_min_two_records", "bl_separator_first", "bl_no_reconcile", "bl_no_family"):
        got = plain_variants[name]["Total"]
        assert got[0] == full[0] and (got[2] < full[2] or got[1] > full[1]), name


def test_ablation(spark, sf, monkeypatch):
    pages, gold = X.pages, workloads.gold_records
    monkeypatch.setattr(X, "pages", lambda *a: pages(*a).where("cast(engine as int) in (0, 3, 40)"))
    monkeypatch.setattr(workloads, "gold_records", lambda *a: gold(*a).where("engine in (0, 3, 40)"))
    rows = defaultdict(list)
    for r in Q["wl_ablation"](spark, sf).collect():
        rows[r.variant].append(r)
    for name in ("bl_no_reconcile", "bl_patterns_only"):
        assert table(rows[name]) == table(Q[name](spark, sf).collect())
    assert len(rows) == 6


def test_grids_need_granularity(spark, sf, gold):
    pages = defaultdict(list)
    for r in workloads.grid_gallery(spark, sf).withColumn("engine", F.col("engine").cast("int")).orderBy("page_id").collect():
        pages[r.engine].append(r)
    true = {k: v for k, v in gold.items() if k[0] in workloads.GRID}
    rows = defaultdict(list)
    for r in Q["wl_granularity"](spark, sf).collect():
        rows[r.variant].append(r)
    for name in ("full", "bl_no_granularity"):
        c = Config().but(**VARIANTS[name])
        assert table(rows[name]) == by_split(plain_verdicts(plain_extraction(pages, c, workloads.GRID), defaultdict(dict, true), c.partial_rule == "strict"))
    full, without = (table(rows[n])["Total"] for n in ("full", "bl_no_granularity"))
    assert full[0] == without[0] == 200 and full[2] == 160 and without[2] == 0  # price lines break the other 40 pages


def test_stages(spark, sf, gallery):
    c = Config()
    some = (0, 1, 4, 9, 38, 50, 60)
    got = {s: defaultdict(set) for s in ("patterns", "markers", "final")}
    for stage, name in (("patterns", "q_pattern_sections"), ("markers", "q_marker_sections"), ("final", "q_final_sections")):
        rows = Q[name](spark, sf).collect()
        assert {int(r.engine) for r in rows} == set(range(119))
        for r in rows:
            got[stage][int(r.engine)].add((r.page_id, r.section_no, r.record_no, r.lo, r.hi))
    models = {int(r.engine): r for r in Q["q_models"](spark, sf).collect()}
    assert len(models) == 119
    flat = lambda found: {(p, i, k, a, b) for p, ss in found.items() for i, s in enumerate(ss) for k, (a, b) in enumerate(s.records or [(s.lo, s.hi)])}
    families = Counter()
    for e in range(119):
        ps = [page_of(r) for r in gallery[e] if r.split == "sample"]
        made = I.induce_pages(ps, c)
        m = models[e]
        assert (m.n_rules, m.n_families, m.n_pages, m.edges, m.cliques) == (len(made["rules"]), len(made["families"]), 5, made["edges"], made["cliques"])
        families.update(f["kind"] for f in made["families"])
        if e in some:
            marks = M.marker_lines(ps, c)
            mined = {p.id: patterns.mine(p) for p in ps}
            assert got["patterns"][e] == flat(mined)
            assert got["markers"][e] == flat({p.id: M.marker_sections(p, M.without_repeats(p, marks[p.id], mined[p.id])) for p in ps})
            assert got["final"][e] == flat(I.page_sections(ps, c)[0])
    assert {r.kind: r.families for r in Q["q_family_type1"](spark, sf).collect()} == dict(families)
    lines = {(int(r.engine), r.split): (r.n_lines, r.n_pages, r.paths) for r in Q["q_page_lines"](spark, sf).collect()}
    for (e, split), v in lines.items():
        ps = [page_of(r) for r in gallery[e] if r.split == split]
        assert v == (sum(len(p.lines) for p in ps), 5, len({x.signature for p in ps for x in p.lines}))
    cost = Q["wl_cost"](spark, sf).first()
    assert cost.edges == sum(m.edges for m in models.values()) and cost.rules == sum(m.n_rules for m in models.values()) and cost.families == sum(families.values())
    assert 0 < cost.trees and 0 < cost.spared and cost.forests <= cost.trees + cost.spared and cost.partitions < cost.record_pairs
    treedist.reset_cost()
    assert treedist.forest_distance((("a", ()), ("c", ())), (("a", ()),)) == 0.5 and (treedist.COST["forests"], treedist.COST["trees"], treedist.COST["spared"]) == (1, 0, 1)
    marked = sum(len(v) for e in range(119) for v in M.marker_lines([page_of(r) for r in gallery[e] if r.split == "sample"], c).values())
    assert cost.marker_lines == marked and cost.candidate_pairs >= cost.votes / 2


def test_pages(spark, sf):
    from pagesections.sources import tables as T

    rows = T.pages(spark, sf).collect()
    lines = Counter()
    for r in rows:
        lines.update(x.type for x in page_of(r).lines)
    assert {r.type_code: r.n for r in Q["q_line_types"](spark, sf).collect()} == dict(lines)
    sampled = defaultdict(set)
    for r in Q["q_sample_pages"](spark, sf).collect():
        sampled[r.engine].add(r.page_id)
    every = Counter(r.engine for r in rows)
    assert {e: len(v) for e, v in sampled.items()} == {e: min(5, n) for e, n in every.items()}
    for name, engine, change in (("wl_pages_templates", "fingerprint", {}), ("wl_pages_hosts", "host", VARIANTS["bl_markers_only"])):
        c = Config().but(**change)
        pages = T.pages(spark, sf, engine)
        chosen = {(r.engine, r.page_id) for r in T.sample_pages(pages, c.samples).collect()}
        by = defaultdict(list)
        for r in sorted(pages.collect(), key=lambda r: r.page_id):
            by[r.engine].append(r)
        got = {(r.engine, r.page_id): r.n_sections for r in Q[name](spark, sf).collect()}
        want = {}
        for e, rs in by.items():
            model = I.induce_pages([page_of(r, c) for r in rs if (e, r.page_id) in chosen], c)
            for r in rs:
                want[e, r.page_id] = len([s for s in R.extract(page_of(r, c), json.loads(json.dumps({k: model[k] for k in ("rules", "families", "stops")}))) if s.records])
        assert got == want and sum(n > 0 for n in got.values()) > 0.9 * len(got), name


def test_others(spark, sf, small, gallery):
    r = Q["bl_brute_force"](spark, sf).first()
    assert r.sections > 1500 and r.share_of_best > 0.99 and r.best_found <= r.sections
    m = Q["wl_marker_share"](spark, sf).first()
    assert m.sections == 2582 and m.left_share == 100 and m.right_share > 99 and m.explicit_share >= m.left_share and m.both_share <= m.right_share
    w = {x["w"]: (x["actual"], x["extracted"], x["perfect"], x["partial"]) for x in Q["wl_parameter_w"](spark, small).collect()}
    assert set(w) == {1.0, 1.8, 3.0} and w[1.8] == table(Q["wl_t1_all"](spark, small).collect())["Total"]
    t = {x.step: x for x in Q["wl_timing"](spark, sf).collect()}
    assert t["induce"].items == 119 and t["extract"].items == 1190 and 0 < t["induce"].seconds_each < 20 and 0 < t["extract"].seconds_each < 1
    nations = spark.read.parquet(f"{sf}/nation.parquet").collect()
    for k in {n.n_regionkey for n in nations}:
        ids = [n.n_nationkey for n in nations if n.n_regionkey == k]
        scores = {(a, b + 100): (a * 37 + (b + 100) * 91 + a * (b + 100)) % 997 / 997 for a in ids for b in ids}
        assert sorted((x.a, x.b) for x in Q["q_stable_match"](spark, sf).where(F.col("k") == k).collect()) == matching.stable_match(scores, 0.1)
    docs = {x.lang: x["count"] for x in spark.read.parquet(f"{sf}/documents.parquet").groupBy("lang").count().collect()}
    got = {x.lang: x["count"] for x in Q["q_sample_by"](spark, sf).collect()}
    assert set(got) == {"en", "fr"} and abs(got["en"] - 0.1 * docs["en"]) < 5 * (0.09 * docs["en"]) ** 0.5 and abs(got["fr"] - 0.5 * docs["fr"]) < 5 * (0.25 * docs["fr"]) ** 0.5
    exact = spark.read.parquet(f"{sf}/lineitem.parquet").groupBy("l_returnflag").agg(F.countDistinct("l_orderkey").alias("n"), F.percentile("l_extendedprice", 0.9).alias("p")).collect()
    near = {x.l_returnflag: x for x in Q["q_approx_aggregates"](spark, sf).collect()}
    assert all(abs(near[x.l_returnflag].orders / x.n - 1) < 0.1 and abs(near[x.l_returnflag].p90 / x.p - 1) < 0.05 for x in exact)


def test_tree_distances_of_page_trees(spark, sf, gallery):
    """The Column form against the plain one on records' trees as they are on pages, both variants."""
    from pagesections.functions import tree_columns as TC

    p = page_of(gallery[2][0])
    listed = lambda t: [t[0], *map(listed, t[1])]
    whole = p.forest(0, len(p.lines) - 1)
    trees = list({t: 0 for top in whole for t in (top, *top[1])})[:14]
    assert len(trees) > 5 and max(json.dumps(listed(t)).count("[") for t in trees) > 10
    rows = [(i, j, json.dumps(listed(a)), json.dumps(listed(b))) for i, a in enumerate(trees) for j, b in enumerate(trees)]
    df = spark.createDataFrame(rows, "i int, j int, a string, b string").select("i", "j", TC.tree_distance_col(F.col("a"), F.col("b")).alias("d"), TC.tree_lower_bound_col(F.col("a"), F.col("b")).alias("low"))
    assert all(abs(r.d - tree_distance(trees[r.i], trees[r.j], "ordered")) < 1e-9 and r.low <= min(r.d, tree_distance(trees[r.i], trees[r.j], "topdown")) + 1e-9 for r in df.collect())
