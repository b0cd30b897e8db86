import random

import pytest
from pyspark.sql import functions as F

from grove.docs.label import literal_elements, parse_literal
from grove.model import Node, Scheme, Twig, is_optimal, parse_twig
from grove.operators.cursor import Run, TagRun
from grove.operators.holistic import lookahead_twig_join, multi_stream_twig_join, tag_holistic_join
from grove.operators.setjoin import redundancy, set_twig_join
from grove.operators.structural import binary_decomposition_join, brute_force_twig, count_by_root, match_nodes, structural_join
from grove.plans.schemes import assign_streams, build_catalog, is_refinement, prune_relational, prune_streams, related, stream_column

FIVE = "a1(e1(d1), a2(d2, b1(c1)), b2(d3(c2)))"
SIX = "a1(b1(a2(c1)), b2(a3(c2, b4(e1, d1))), b3(a4(b5(e2)), d2))"
EXAMPLES = [(FIVE, "a[//d]/b/c", 1), (FIVE, "a[//d]/b//c", 4), (SIX, "a[//c]/b[/d]//e", 3), (SIX, "a[//c]//b[//d]//e", 7), ("a1(d1, z1(b1(c1), c2), b2, a2(d2, b3(c3)))", "a[d]/b/c", 1),
            ("a1(b1(c1), d1, d2, d3)", "a[b/c]//d", 3), ("a1(b1, a2(c1, c2, b2), c3)", "a[/b]/c", 3), ("a1(b1, a2(c1, c2, b2, c3))", "a[/b]/c", 3)]


@pytest.mark.parametrize("tree,text,n", EXAMPLES)
def test_examples_by_every_method(spark, tree, text, n):
    e, q = literal_elements(spark, tree).cache(), parse_twig(text)
    want = sorted(map(tuple, brute_force_twig(e, q).collect()))
    assert len(want) == n
    for df in [*(multi_stream_twig_join(e, q, s) for s in Scheme), multi_stream_twig_join(e, q, Scheme.TAG_LEVEL, prune=False), tag_holistic_join(e, q), lookahead_twig_join(e, q), binary_decomposition_join(e, q), set_twig_join(e, q)]:
        assert sorted(map(tuple, df.collect())) == want
    assert count_by_root(e, q).agg(F.sum("matches")).first()[0] == n
    last = q.tags[-1]
    assert {r[0] for r in match_nodes(e, q, last).select("start_pos").collect()} == {w[-1] for w in want}


def test_trace_of_the_two_branch_example(spark):
    e = literal_elements(spark, SIX)
    key = {r["start_pos"]: r["node_key"] for r in e.collect()}
    rows = multi_stream_twig_join(e, parse_twig("a[//c]/b[/d]//e"), Scheme.PREFIX_PATH, collect="trace").orderBy("step").collect()
    assert [key[r["start_pos"]] for r in rows] == "a1 c1 a3 c2 b4 e1 d1 b3 e2 d2".split()


def test_redundant_paths(spark):
    e, q = literal_elements(spark, "a1(d1, z1(b1(c1), c2), b2, a2(d2, b3(c3)))").cache(), parse_twig("a[d]/b/c")
    m = set_twig_join(e, q)
    extra = lambda **k: sum(r["paths"] - r["useful"] for r in redundancy(multi_stream_twig_join(e, q, collect="paths", **k), q, m).collect())
    assert extra(scheme=Scheme.TAG_LEVEL, group_levels=False) == 1
    assert extra(scheme=Scheme.TAG_LEVEL) == 0
    assert extra(scheme=Scheme.PREFIX_PATH) == 0


def _random_case(seed):
    rng = random.Random(seed)
    rows, n = [], rng.randint(2, 40)
    kids = {0: []}
    for i in range(1, n):
        p = rng.choice(list(kids))
        kids[p].append(i)
        kids[i] = []
    tags = [rng.choice("abcd") for _ in range(n)]
    clock = 0

    def walk(i, level, path, anc):
        nonlocal clock
        clock += 1
        start, at = clock, len(rows)
        rows.append(None)
        path = [*path, tags[i]]
        for k in kids[i]:
            walk(k, level + 1, path, [*anc, start])
        if kids[i]:
            clock += 1
        rows[at] = {"s": start, "e": clock, "l": level, "tag": tags[i], "path": "/".join(path)}

    walk(0, 1, [], [])
    names = rng.sample("abcd", rng.randint(1, 4))
    children = {t: [] for t in names}
    for k, t in enumerate(names[1:], 1):
        children[rng.choice(names[:k])].append((t, rng.choice(["pc", "ad"])))
    make = lambda t, axis: Node(t, axis, tuple(make(c, a) for c, a in children[t]))
    return rows, Twig(make(names[0], "ad"))


def _brute(rows, twig):
    out = [{twig.root.tag: r} for r in rows if r["tag"] == twig.root.tag]
    for p, c, axis in twig.edges():
        out = [{**m, c: r} for m in out for r in rows if r["tag"] == c and r["s"] > m[p]["s"] and r["e"] < m[p]["e"] and (axis == "ad" or r["l"] == m[p]["l"] + 1)]
    return out


@pytest.mark.parametrize("scheme", [Scheme.TAG, Scheme.TAG_LEVEL, Scheme.PREFIX_PATH])
def test_cursor_on_random_trees(scheme):
    key = {Scheme.TAG: lambda r: r["tag"], Scheme.TAG_LEVEL: lambda r: f"{r['tag']}@{r['l']}", Scheme.PREFIX_PATH: lambda r: r["path"]}[scheme]
    for seed in range(300):
        rows, twig = _random_case(seed)
        streams, catalog = {}, {}
        for r in sorted(rows, key=lambda r: r["s"]):
            streams.setdefault(key(r), []).append((r["s"], r["e"], r["l"]))
            catalog.setdefault(key(r), {"stream_id": key(r), "tag": r["tag"], "level": r["l"], "path": r["path"]})
        nodes, solution = prune_streams(list(catalog.values()), twig, scheme)
        ids = {t: [s["stream_id"] for s in ss] for t, ss in nodes.items()}
        used = {(leaf.tag, tuple(m[n.tag]["s"] for n in twig.path_to(leaf.tag))) for m in _brute(rows, twig) for leaf in twig.leaves()}
        for runner in (Run, TagRun) if scheme is Scheme.TAG else (Run,):
            run = runner(twig, streams, ids, solution).go()
            assert used <= set(run.paths) and len(set(run.paths)) == len(run.paths), seed
            if is_optimal(scheme, twig) and not (scheme is Scheme.TAG_LEVEL and "pc_only" in twig.classes() and "path" not in twig.classes()):
                assert set(run.paths) == used, seed
            assert run.measures["peak_stacked"] <= len(twig.tags) * max(r["l"] for r in rows)
            assert run.measures["elements_scanned"] <= sum(len(streams[i]) for x in ids.values() for i in x)


def test_pruning_and_refinement(spark):
    e = literal_elements(spark, FIVE).cache()
    q = parse_twig("a[//d]/b/c")
    for scheme in (Scheme.TAG_LEVEL, Scheme.PREFIX_PATH):
        catalog = build_catalog(assign_streams(e, scheme)).collect()
        kept = {s["stream_id"] for ss in prune_streams([r.asDict() for r in catalog], q, scheme)[0].values() for s in ss}
        if scheme is Scheme.TAG_LEVEL:
            assert kept == {"a@2", "b@3", "c@4", "d@3"}
        else:
            assert kept == {r["stream_id"] for r in prune_relational(build_catalog(assign_streams(e, scheme)), q).collect()}
    assert is_refinement(e, stream_column(Scheme.PREFIX_PATH), stream_column(Scheme.TAG_LEVEL))
    assert is_refinement(e, stream_column(Scheme.TAG_LEVEL), stream_column(Scheme.TAG))
    assert not is_refinement(e, stream_column(Scheme.TAG), stream_column(Scheme.TAG_LEVEL))
    assert related(Scheme.TAG, {}, {}, "pc")


def test_structural_join_forms_agree(spark):
    e = literal_elements(spark, SIX).cache()
    a, b = e.where("tag = 'a'"), e.where("tag = 'b'")
    want = sorted(map(tuple, structural_join(a, b, how="range").collect()))
    assert want == sorted(map(tuple, structural_join(a, b).collect())) == sorted(map(tuple, structural_join(a, b, how="bins", bin_width=5).collect()))


def test_parser_and_empty_inputs(spark):
    q = parse_twig('//a[/b="x"][//c]/d//e')
    assert q.tags == ["a", "b", "c", "d", "e"] and q.classes() == {"one_branch"}
    with pytest.raises(ValueError):
        parse_twig("a/b/a")
    with pytest.raises(ValueError):
        parse_twig("a[b")
    e = literal_elements(spark, FIVE)
    assert set_twig_join(e, parse_twig("a/x")).count() == 0
    assert multi_stream_twig_join(e, parse_twig("a/x")).count() == 0
    assert set_twig_join(e.limit(0), parse_twig("a/b")).count() == 0
    assert parse_literal("a1(b1)") == ("a1", [("b1", [])])
