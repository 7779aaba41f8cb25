"""Distances, trees, rendering and the stages against worked examples and brute force."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from pagesections.config import Config
from pagesections.functions import distances as D
from pagesections.functions import paths as P
from pagesections.functions import treedist as T
from pagesections.operators import cliques, granularity, markers, matching, partition, patterns, reconcile, rules
from pagesections.operators.page import Page, Section, clean_text
from pagesections.sources import html as H

C = Config()
PATH = "<HTML>C<HEAD>S<BODY>C<B>S<TABLE>S<TABLE>C<TBODY>C<TR>C<TD>S<TD>S<TD>S<TD>C"


def test_path_text_and_compact():
    nodes = P.parse_path(PATH)
    assert P.format_path(nodes) == PATH
    assert P.compact(nodes) == (("HTML", 0), ("BODY", 1), ("TABLE", 2), ("TBODY", 0), ("TR", 0), ("TD", 3))


def test_path_distance():
    path = lambda *s: tuple(zip("abc", s))
    assert P.path_distance(path(0, 1, 2), path(0, 1, 4)) == pytest.approx(0.4)
    assert P.path_distance(path(0, 2, 0), path(0, 0, 2)) == 2.0
    assert P.path_distance(path(0, 0, 0), path(0, 0, 0)) == 0
    assert P.path_distance(path(0, 1, 2), (("a", 0), ("x", 1), ("c", 2))) is None


def test_steps_after_the_last_downward_node():
    a, b = (P.parse_path("<HTML>C<BODY>C" + "<BR>S" * n) for n in (1, 3))
    assert P.path_distance(P.compact(a), P.compact(b)) == 0
    assert P.path_distance(P.compact(a, tail=True), P.compact(b, tail=True)) == pytest.approx(2 / 3)


def test_paths_as_columns(spark):
    df = spark.createDataFrame([(PATH, PATH.replace("<TD>S<TD>S<TD>S", "<TD>S")), (PATH, "<HTML>C<BODY>C")], "a string, b string")
    c = [P.compact_col(P.tag_path(F.col(x))) for x in "ab"]
    got = df.select(c[0].alias("c"), P.path_distance_col(*c).alias("d")).collect()
    assert [(n.tag, n.skip) for n in got[0].c] == list(P.compact(P.parse_path(PATH)))
    assert got[0].d == pytest.approx(2 / 6) and got[1].d is None


def test_line_distances():
    assert D.attr_distance("ab", "bc") == 0.5 and D.attr_distance("", "") == 0 and D.attr_distance("a", "") == 1
    assert D.position_distance(0, 100) == pytest.approx(0.586, abs=1e-3) and D.position_distance(0, 2700) == 1 and D.position_distance(0, 2600) < 1
    assert D.type_distance(1, 3) == 0.5 and D.type_distance(1, 2) == 1
    with pytest.raises(ValueError):
        Config(u=(1, 1, 1))


def lines(rng, n):
    return [(rng.randrange(1, 9), rng.randrange(0, 300, 10), tuple(sorted(rng.sample("abcd", rng.randrange(1, 3))))) for _ in range(n)]


def test_columns_equal_kernels(spark):
    rng = random.Random(1)
    recs = [[lines(rng, rng.randrange(1, 5)) for _ in range(rng.randrange(1, 5))] for _ in range(20)]
    df = spark.createDataFrame([(i, [[(t, x, list(a)) for t, x, a in r] for r in s]) for i, s in enumerate(recs)], "i int, s array<array<struct<type:int,x:int,attrs:array<string>>>>")
    got = df.select("i", F.transform("s", lambda r: D.record_diversity(r)).alias("dv"), D.inter_record_distance(F.col("s")).alias("ir"), D.cohesion_col(F.col("s")).alias("co")).collect()
    c = Config(v=(0, 0.25, 0.25, 0.25, 0.25))
    for r in got:
        s = recs[r.i]
        dv = [D.diversity(x) for x in s]
        ir = D.inter_record([((), D.block_features(x)) for x in s], lambda a, b: D.record_distance(a, b, c))
        assert r.dv == pytest.approx(dv) and r.ir == pytest.approx(ir) and r.co == pytest.approx(D.cohesion(dv, ir))


def test_properties_of_distances():
    rng = random.Random(2)
    for _ in range(200):
        a, b = lines(rng, 1)[0], lines(rng, 1)[0]
        d = D.line_distance(a, b)
        assert 0 <= d <= 1 and d == D.line_distance(b, a) and D.line_distance(a, a) == 0
        r = lines(rng, rng.randrange(2, 6))
        n = len(r)
        plain = sum(D.line_distance(x, y) for x, y in itertools.combinations(r, 2)) / (n * (n - 1) / 2)
        assert D.diversity(r) == pytest.approx(plain)
    assert D.inter_record([1], None) == 0 and D.diversity([a]) == 0


def tree(rng, n):
    t = (rng.choice("ab"), ())
    for _ in range(n):
        t = (rng.choice("ab"), (t,)) if rng.random() < 0.5 else (t[0], (*t[1], (rng.choice("ab"), ())))
    return t


def plain_edits(f, g, memo):
    """Edit distance of ordered forests by removing the last tree's root on either side."""
    if (f, g) not in memo:
        if not f and not g:
            memo[f, g] = 0
        elif not f:
            memo[f, g] = plain_edits(f, g[:-1] + g[-1][1], memo) + 1
        elif not g:
            memo[f, g] = plain_edits(f[:-1] + f[-1][1], g, memo) + 1
        else:
            memo[f, g] = min(
                plain_edits(f[:-1] + f[-1][1], g, memo) + 1, plain_edits(f, g[:-1] + g[-1][1], memo) + 1,
                plain_edits(f[-1][1], g[-1][1], memo) + plain_edits(f[:-1], g[:-1], memo) + (f[-1][0] != g[-1][0]),
            )
    return memo[f, g]


def test_tree_distance():
    rng = random.Random(3)
    for _ in range(120):
        a, b = tree(rng, rng.randrange(6)), tree(rng, rng.randrange(6))
        edits = T.ordered_edits(a, b)
        assert edits == plain_edits((a,), (b,), {}) == T.ordered_edits(b, a)
        assert T.tree_lower_bound(a, b) <= T.tree_distance(a, b) + 1e-12 and T.tree_distance(a, a) == 0
        assert T.topdown_edits(a, b) >= edits
        assert 0 <= T.forest_distance((a, b), (b,)) <= 1


TRAP = """<html><head><script>var s = '</p>';</script></head><body><ul><li>one<li><b>two</ul><!-- no --><p><b>bold<br>still
 bold<p>after &amp; more<hr><table><tr><td>a<td><a href=x>b</a></table><img src=y><h2>head</h2><a href=/z>link</a> text"""


def test_renderer_traps():
    p = Page(0, TRAP)
    got = [(x.type, x.text) for x in p.lines]
    assert got == [(H.TEXT, "one"), (H.TEXT, "two"), (H.TEXT, "bold"), (H.TEXT, "still bold"), (H.TEXT, "after & more"), (H.RULE, ""), (H.TEXT, "a"), (H.LINK, "b"), (H.IMAGE, ""), (H.HEADING, "head"), (H.MIXED, "link text")]
    assert "bold" in p.lines[4].attrs[0] and p.lines[7].x == 100 and p.lines[0].x == 40
    assert Page(0, None).lines == [] and Page(0, "").lines == []


def test_clean_text():
    assert clean_text("Your search returned 578 matches.") == clean_text("Your search returned 89 matches.")
    assert clean_text("About java 12", ["Java"]) == "About"


def page(*sections):
    """Sections are lists of records, records lists of lines; a string is a heading."""
    out = []
    for s in sections:
        out.append(f"<h3>{s}</h3>" if isinstance(s, str) else "<ul>" + "".join(f"<li><a href=x>{r[0]}</a>" + "".join(f"<br>{t}" for t in r[1:]) + "</li>" for r in s) + "</ul>")
    return "<html><body>" + "".join(out) + "</body></html>"


def recs(name, n, lines_=2):
    return [[f"{name}{chr(97 + i)}{chr(97 + j)}" for j in range(lines_)] for i in range(n)]


def test_markers_segments_and_false_markers():
    a = Page(1, page("Books", recs("x", 3), "Music", [["m1 x", "Price 1"], ["m2 y", "Price 2"], ["m3 z", "Price 3"]], "End"))
    b = Page(2, page("Books", recs("y", 4), "Music", [["n1 q", "Price 4"], ["n2 r", "Price 5"], ["n3 s", "Price 6"]], "End"))
    m = markers.marker_lines([a, b])[1]
    assert {a.lines[n].text for n in m} == {"Books", "Music", "End", "Price 1", "Price 2", "Price 3"}
    kept = markers.without_repeats(a, m, patterns.mine(a))
    assert {a.lines[n].text for n in kept} == {"Books", "Music", "End"}
    s = markers.marker_sections(a, {0, 1, 4, 6})
    assert [(x.lo, x.hi) for x in s[:2]] == [(2, 3), (5, 5)]
    total = len(a.lines)
    tiled = sorted([n for x in markers.marker_sections(a, kept) for n in range(x.lo, x.hi + 1)] + sorted(kept))
    assert tiled == list(range(total))


def test_relational_markers_equal_kernel(spark):
    from pagesections.plans import pipeline

    ps = [(1, page("Books", recs("x", 3), "End")), (2, page("Books", recs("y", 4), "Tips", "End")), (3, page("Tips", recs("z", 2), "End"))]
    df = spark.createDataFrame([("e", i, "sample", ["q"], h) for i, h in ps], "engine string, page_id long, split string, query_terms array<string>, html string")
    got = markers.tentative_markers(markers.match_pairs(pipeline.render_lines(df)))
    want = markers.marker_lines([Page(i, h, ["q"]) for i, h in ps])
    found: dict = {1: set(), 2: set(), 3: set()}
    for r in got.collect():
        found[r.page_id].add(r.line_no)
    assert found == want


def test_cases():
    assert [reconcile.case_of((2, 5), m) for m in ((2, 5), (3, 4), (1, 9), (4, 8), (6, 9))] == list(reconcile.CASES)


def test_mining_choosing_and_merging():
    p = Page(1, page(recs("x", 5)))
    s = patterns.mine(p)
    assert len(s) == 1 and s[0].records == [(0, 1), (2, 3), (4, 5), (6, 7), (8, 9)]
    assert partition.choose(p, 0, 9)[0] == s[0].records
    one = Page(1, page(recs("x", 1, 3)))
    assert partition.choose(one, 0, 2)[0] == [(0, 2)]
    flat = Page(1, "<html><body>" + "".join(f"<p><a href=x>{c}</a></p><p>text {c}</p>" for c in "abcd") + "</body></html>")
    got = granularity.best_merge(flat, Section(0, 7, [(i, i) for i in range(8)], seps=frozenset({"p"})))
    assert got.records == [(0, 1), (2, 3), (4, 5), (6, 7)] and got.seps == {"p*2"}
    assert partition.merged([(0, 0), (1, 1), (2, 2)], 2) == [(0, 2)]


def test_single_sections_join():
    p = Page(1, page([["a", "b"]], [["c", "d"]], [["e", "f"]]))
    got = granularity.join_single_sections(p, [Section(0, 1, [(0, 1)]), Section(2, 3, [(2, 3)]), Section(4, 5, [(4, 5)])], set())
    assert len(got) == 1 and len(got[0].records) == 3


def test_oversized_records():
    both = "<html><body>" + "".join(f"<div><ul>{''.join(f'<li><a href=x>{s}{i}</a><br>t{s}{i}</li>' for i in 'abc')}</ul></div>" for s in "xy") + "</body></html>"
    p = Page(1, both)
    got = granularity.check_oversized(p, Section(0, 11, [(0, 5), (6, 11)]))
    assert [r for s in got for r in s.records] == [(i, i + 1) for i in range(0, 12, 2)]


def plain_chooser(p, lo, hi):
    """Best cohesion over all partitions of the lines."""
    n = hi - lo + 1
    best = 0.0
    for cuts in itertools.product([0, 1], repeat=n - 1):
        edges = [lo, *[lo + i + 1 for i, c in enumerate(cuts) if c], hi + 1]
        best = max(best, p.cohesion(list(zip(edges, [e - 1 for e in edges[1:]]))))
    return best


def test_chooser_reaches_the_best_partition():
    p = Page(1, page(recs("x", 4)))
    assert p.cohesion(partition.choose(p, 0, 7)[0]) == pytest.approx(plain_chooser(p, 0, 7))


def test_cliques_brute_force():
    rng = random.Random(4)
    for _ in range(40):
        n = rng.randrange(2, 8)
        e = [(a, b) for a, b in itertools.combinations(range(n), 2) if rng.random() < 0.5]
        near = {frozenset(x) for x in e}
        full = [s for k in range(2, n + 1) for s in itertools.combinations(range(n), k) if all(frozenset(x) in near for x in itertools.combinations(s, 2))]
        want = sorted(s for s in full if not any(set(s) < set(t) for t in full))
        assert cliques.maximal_cliques(e) == want
        groups = cliques.groups(want, {x: 1.0 for x in e})
        assert len({v for g in groups for v in g}) == sum(map(len, groups))


def test_stable_matching_has_no_blocking_pair(spark):
    rng = random.Random(5)
    for _ in range(30):
        scores = {(a, b): rng.random() for a in range(4) for b in range(10, 14)}
        m = dict(matching.stable_match(scores, 0.3))
        back = {b: a for a, b in m.items()}
        for (a, b), s in scores.items():
            if s >= 0.3 and m.get(a) != b:
                assert (a in m and scores[a, m[a]] > s) or (b in back and scores[back[b], b] > s)
    df = spark.createDataFrame([(0, a, b, s) for (a, b), s in scores.items()], "k int, a int, b int, score double")
    assert sorted((r.a, r.b) for r in matching.mutual_best(df, 0.3, ["k"]).collect()) == sorted(m.items())


def rule(pref, left, **more):
    return {"pref": pref, "seps": ["li"], "left": [left], "right": [], "left_attrs": [["H"]], "right_attrs": [["F"]], "record_attrs": [["T"]], "order": 1, "instances": 2, "weak": False} | more


def test_families_take_their_rules():
    one = [["html", 0, 0], ["ul", 0, 0]]
    made, rest = rules.build_families([rule(one, "a"), rule(one, "b"), rule([["html", 0, 0], ["p", 0, 0]], "c")])
    assert [f["kind"] for f in made] == [1] and [r["left"] for r in rest] == [["c"]]
    two = [["html", 0, 0], ["tr", 2, 2], ["td", 0, 0]], [["html", 0, 0], ["tr", 4, 4], ["td", 0, 0]]
    made, rest = rules.build_families([rule(p, str(i)) for i, p in enumerate(two)])
    assert made[0]["kind"] == 2 and made[0]["pref"] == [["html", 0, 0]] and made[0]["spref"] == [["td", 0, 0]] and not rest
    made, rest = rules.build_families([rule(one, "a", record_attrs=[["H"]]), rule(one, "b")])
    assert not made and len(rest) == 2


def test_majority():
    assert rules.majority(["a", "a", "b"]) == (["a"], False) and rules.majority(["a", "b"]) == (["a"], True) and rules.majority(["", ""]) == ([], False)
