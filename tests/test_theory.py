import pytest
from pyspark.sql import functions as F

from grove.docs.label import from_nested, label_events, literal_elements, parse_literal
from grove.model import Custom, Scheme, parse_twig
from grove.operators.cursor import PathRun, Run, TagRun
from grove.operators.holistic import lookahead_twig_join, multi_stream_twig_join, path_holistic_join, tag_holistic_join
from grove.operators.setjoin import match_twig, set_twig_join, with_names
from grove.operators.structural import brute_force_twig
from grove.plans.schemes import check_custom, prune_relational, build_catalog, assign_streams, prune_streams, related, solution_streams, useful_bottom_up
from grove.theory import BLOCKED, MATCHING, USELESS, Heads, all_blocked, check_optimality, classify_heads, cpu_bound, is_possible, match_kind, pc_groups
from tests.test_twig import FIVE, SIX, _brute, _random_case

KEYS = {Scheme.TAG: lambda r: r["tag"], Scheme.TAG_LEVEL: lambda r: f"{r['tag']}@{r['l']}", Scheme.PREFIX_PATH: lambda r: r["path"]}


def rows_of(tree):
    return [{"s": r[1], "e": r[2], "l": r[3], "tag": r[4], "path": r[6], "key": r[8]} for r in from_nested(parse_literal(tree))]


def state(rows, twig, scheme, prune=False, **at):
    """Heads of a document; at: element name -> its stream's cursor stands there."""
    lists, labels = {}, {}
    for r in sorted(rows, key=lambda r: r["s"]):
        k = KEYS[scheme](r)
        lists.setdefault(k, []).append((r["s"], r["e"], r["l"]))
        labels.setdefault(k, {"stream_id": k, "tag": r["tag"], "level": r["l"], "path": r["path"]})
    nodes = {t: [k for k, l in labels.items() if l["tag"] == t] for t in twig.tags}
    axis = {c: a for _, c, a in twig.edges()}
    heads = Heads(twig, nodes, lists, lambda s, t, c: related(scheme, labels[s], labels[t], axis[c]))
    by_key = {r.get("key"): r for r in rows}
    for name in at:
        r = by_key[name]
        heads.at[KEYS[scheme](r)] = [x[0] for x in lists[KEYS[scheme](r)]].index(r["s"])
    return heads, labels


def named(heads, rows):
    by = {r["s"]: r["key"] for r in rows}
    return {by[heads.head(s)[0]]: c for (_, s), c in classify_heads(heads).items()}


def test_heads_of_the_first_document():
    rows = rows_of(FIVE)
    heads, _ = state(rows, parse_twig("a[//d]/b/c"), Scheme.TAG_LEVEL)
    got = named(heads, rows)
    assert {k: got[k] for k in ("a1", "a2", "b1", "b2", "c1", "d1")} == {"a1": USELESS, "a2": BLOCKED, "b1": BLOCKED, "b2": USELESS, "c1": BLOCKED, "d1": MATCHING}
    heads, _ = state(rows, parse_twig("a[//d]/b//c"), Scheme.TAG_LEVEL)
    assert all(c == BLOCKED for k, c in named(heads, rows).items()) and all_blocked(heads)
    heads, _ = state(rows, parse_twig("a[//d]/b//c"), Scheme.PREFIX_PATH)
    got = named(heads, rows)
    assert got["a1"] == got["a2"] == MATCHING and not all_blocked(heads)


def test_possible_matches_of_the_printed_examples():
    rows, q, wide = rows_of(FIVE), parse_twig("a[//d]/b/c"), parse_twig("a[//d]/b//c")
    one = {"a": ("a@1", "head"), "d": ("d@3", "head"), "b": ("b@2", "head"), "c": ("c@4", "tail")}
    assert not is_possible(state(rows, q, Scheme.TAG_LEVEL)[0], one)
    assert match_kind(state(rows, wide, Scheme.TAG_LEVEL)[0], one) == "blocked"
    assert not is_possible(state(rows, q, Scheme.TAG_LEVEL)[0], {"a": ("a@2", "tail"), "d": ("d@3", "head"), "b": ("b@3", "head"), "c": ("c@4", "head")})
    assert match_kind(state(rows, q, Scheme.TAG_LEVEL)[0], {"d": ("d@3", "head")}, "d") == "minimal"
    rows, q = rows_of(SIX), parse_twig("a[//c]/b[/d]//e")
    heads, _ = state(rows, q, Scheme.PREFIX_PATH)
    assert not is_possible(heads, {"b": ("a/b", "head"), "d": ("a/b/d", "tail"), "e": ("a/b/a/b/e", "tail")}, "b")
    heads, _ = state(rows, q, Scheme.PREFIX_PATH, b3=1, a3=1)
    assert is_possible(heads, {"a": ("a", "head"), "c": ("a/b/a/c", "head"), "b": ("a/b", "head"), "d": ("a/b/d", "head"), "e": ("a/b/a/b/e", "tail")})
    assert is_possible(heads, {"a": ("a/b/a", "head"), "c": ("a/b/a/c", "tail"), "b": ("a/b/a/b", "head"), "d": ("a/b/a/b/d", "head"), "e": ("a/b/a/b/e", "head")})


def test_all_heads_blocked_in_the_second_document():
    rows = rows_of(SIX)
    heads, _ = state(rows, parse_twig("a[//c]/b[/d]//e"), Scheme.PREFIX_PATH, b3=1, a3=1)
    got = named(heads, rows)
    assert set(got) == {"a1", "a3", "b3", "b4", "c1", "d1", "d2", "e1"} and set(got.values()) == {BLOCKED} and all_blocked(heads)


def test_blocked_under_tags_but_not_under_levels():
    for tree, kind in (("a1(b1, a2(c1, c2, b2), c3)", MATCHING), ("a1(b1, a2(c1, c2, b2, c3))", USELESS)):
        rows, q = rows_of(tree), parse_twig("a[/b]/c")
        assert all_blocked(state(rows, q, Scheme.TAG)[0])
        assert named(state(rows, q, Scheme.TAG_LEVEL)[0], rows)["a1"] == kind


def test_refinement_and_progress_on_random_trees():
    fine = {Scheme.TAG: Scheme.TAG_LEVEL, Scheme.TAG_LEVEL: Scheme.PREFIX_PATH}
    for seed in range(150):
        rows, twig = _random_case(seed)
        kinds = twig.classes()
        for r in rows:
            r["key"] = r["s"]
        found = {s: classify_heads(state(rows, twig, s)[0]) for s in KEYS}
        heads = {s: state(rows, twig, s)[0] for s in KEYS}
        for coarse, finer in fine.items():
            for (tag, stream), c in found[coarse].items():
                start = heads[coarse].head(stream)[0]
                same = [d for (t, s), d in found[finer].items() if t == tag and heads[finer].head(s)[0] == start]
                if c != BLOCKED:
                    assert same == [c], seed
        some = [s for s, good in ((Scheme.TAG, {"ad_only"}), (Scheme.TAG_LEVEL, {"ad_only", "pc_only"}), (Scheme.PREFIX_PATH, {"ad_only", "pc_only", "one_branch"})) if kinds & good]
        for s in some:
            assert not all_blocked(heads[s]), (seed, s)


@pytest.mark.parametrize("scheme", list(KEYS))
def test_index_checks_and_bounds_on_random_trees(scheme):
    for seed in range(150):
        rows, twig = _random_case(seed)
        for r in rows:
            r["key"] = r["s"]
        heads, labels = state(rows, twig, scheme)
        nodes, solution = prune_streams(list(labels.values()), twig, scheme)
        ids = {t: [s["stream_id"] for s in ss] for t, ss in nodes.items()}
        useful = {(leaf.tag, tuple(m[n.tag]["s"] for n in twig.path_to(leaf.tag))) for m in _brute(rows, twig) for leaf in twig.leaves()}
        a, b = (Run(twig, heads.rows, ids, solution, min_index=k).go() for k in (True, False))
        assert a.paths == b.paths and a.trace == b.trace
        assert a.measures["min_updates"] <= sum(map(len, ids.values())) * len(twig.tags) * max(1, a.measures["elements_scanned"]) <= max(1, cpu_bound(a)) * len(twig.tags)
        done = check_optimality(a, useful, max(r["l"] for r in rows))
        assert done["scanned_once"] and done["bounded_space"]
        if not twig.branches() and scheme is Scheme.TAG:
            paths = [set(r(twig, heads.rows, {t: [t] if t in heads.rows else [] for t in twig.tags}, None).go().paths) for r in (PathRun, TagRun)]
            assert paths[0] == paths[1] == useful


def test_level_groups():
    rows = rows_of(FIVE)
    _, labels = state(rows, parse_twig("a[d]/b/c"), Scheme.TAG_LEVEL)
    q = parse_twig("a[d]/b/c")
    nodes, _ = prune_streams(list(labels.values()), q, Scheme.TAG_LEVEL)
    assert pc_groups(nodes, q) == {2: {"a": ["a@2"], "d": ["d@3"], "b": ["b@3"], "c": ["c@4"]}}


def test_variants_agree_on_spark(spark):
    e, q = literal_elements(spark, SIX).cache(), parse_twig("a[//c]/b[/d]//e")
    want = sorted(map(tuple, brute_force_twig(e, q).collect()))
    rows = lambda df: sorted(map(tuple, df.collect()))
    for k in ({"prune": "document"}, {"prune": "up"}, {"split": True}, {"min_index": False}, {"scheme": Custom("path")}):
        assert rows(multi_stream_twig_join(e, q, **k)) == want
    for f in (tag_holistic_join, lookahead_twig_join):
        assert rows(f(e, q, split=True)) == want
    found = {r["metric"]: r["value"] for r in multi_stream_twig_join(e, q, collect="measures", check=True).collect()}
    assert found["blocked_selections"] > 0
    line = parse_twig("a//b/e")
    assert rows(path_holistic_join(e, line)) == rows(path_holistic_join(e, line, split=True)) == rows(match_twig(e, line)) == rows(brute_force_twig(e, line))
    with pytest.raises(ValueError):
        path_holistic_join(e, q)
    ordered = multi_stream_twig_join(e, q, collect="paths", order="root").coalesce(1).collect()
    by_leaf = {}
    for r in ordered:
        by_leaf.setdefault(r["leaf"], []).append(r["starts"])
    assert all(v == sorted(v) for v in by_leaf.values())
    with pytest.raises(ValueError):
        check_custom(e, Custom("level"))


def test_pruning_forms_agree(spark):
    e = literal_elements(spark, SIX).cache()
    for text in ("a[//c]/b[/d]//e", "a/b/d", "b//e"):
        q = parse_twig(text)
        for scheme in (Scheme.TAG_LEVEL, Scheme.PREFIX_PATH):
            catalog = build_catalog(assign_streams(e, scheme)).cache()
            rows = [r.asDict() for r in catalog.collect()]
            for half in (True, False):
                nodes, solution = prune_streams(rows, q, scheme, top_down=half)
                assert {r["stream_id"] for r in prune_relational(catalog, q, scheme, half).collect()} == {s["stream_id"] for ss in nodes.values() for s in ss}
            assert useful_bottom_up(catalog, q, scheme).count() >= prune_relational(catalog, q, scheme).count()
            pairs = {(r["parent_stream"], r["child_node"], r["child_stream"]) for r in solution_streams(catalog, q, scheme).collect()}
            assert {(p, c, x) for (p, c), ids in prune_streams(rows, q, scheme)[1].items() for x in ids} <= pairs


def test_repeated_tags(spark):
    e = literal_elements(spark, "a1(b1(a2(b2)), b3)")
    q = parse_twig("a//b//a/b", allow_repeats=True)
    assert match_twig(e, q).count() == 1
    named_elements, twig = with_names(e, q)
    assert twig.tags == ["a", "b", "a_2", "b_2"] and set_twig_join(named_elements.limit(0), twig).count() == 0


def test_labels_from_events(spark):
    for tree, cut in ((FIVE, 0), (SIX, 0), (FIVE, 3)):
        rows = from_nested(parse_literal(tree))
        marks = sorted([(r[1], 0, "open", r) for r in rows] + [(r[2], 1, "close", r) for r in rows], key=lambda m: (m[0], m[1]))
        marks = marks[: len(marks) - cut]  # without the last closes
        events = spark.createDataFrame([(0, k, kind, r[4], r[8], None) for k, (_, _, kind, r) in enumerate(marks)], "doc_id long, seq int, kind string, tag string, node_key string, value string")
        got = {tuple(r[c] for c in ("start_pos", "end_pos", "level", "tag", "parent_start", "path")) + (tuple(r["anc"]),) for r in label_events(events).collect()}
        assert got == {(r[1], r[2], r[3], r[4], r[5], r[6], tuple(r[7])) for r in rows}


def test_counting_and_existence(spark):
    e, q = literal_elements(spark, FIVE), parse_twig("a[//d]/b//c")
    assert match_twig(e, q, want="count").agg(F.sum("matches")).first()[0] == 4
    assert match_twig(e, q, want="exists") and not match_twig(e, parse_twig("a/x"), want="exists")
    assert match_twig(e, q, want="paths").count() == 6
