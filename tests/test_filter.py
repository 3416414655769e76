"""Methods and variants against each other, against hand-made cases and against independent engines."""

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from pathsieve import baselines, book, measures
from pathsieve.index import build as ix
from pathsieve.match import events, screen
from pathsieve.match.filter import filter_docs
from pathsieve.operators import trees
from pathsieve.paths.parse import parse
from pathsieve.paths.steps import compile_query, path_regex
from pathsieve.plans import queries as P
from pathsieve.shred import markup
from pathsieve.workload.queries import queries as draw

MIXED = [p for p, _ in [*P.H1, *P.H4, *P.H4T, *P.H5, *P.H5A, *P.H5N, *P.EDGES]]


def pairs(df):
    rows = [tuple(r) for r in df.select("doc_id", "query_id").collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


@pytest.fixture(scope="module")
def orders(spark, sf):
    nodes = trees.order_tree(spark, sf).where("doc_id < 120").persist()
    nodes.count()
    return nodes


def test_parse_round_trip():
    for p in MIXED + ["//p[price/m<300]/name", "/a[not(b or @c='x')]//d[contains(., 'q')]", "a//*/b"]:
        assert str(parse(str(parse(p)))) == str(parse(p))
    for bad in ["", "/", "/a[", "/a]", "//a[@]", "/a[@b=]", "a b"]:
        with pytest.raises(ValueError):
            parse(bad)


def test_steps_follow_the_rules():
    got = [(q, s.seq, s.tag, s.position, s.relative_pos, s.level) for q, p in P.WORKED for s in compile_query(q, p)[0].steps]
    assert got == P.STEP_ROWS
    inner = compile_query(0, "//line[item[SMALL/Brand_7]//gear]")
    assert [(a.branch, s.tag, s.next) for a in inner for s in a.steps] == [
        (0, "line", [(1, 1)]), (1, "item", [(1, 2), (2, 1)]), (1, "gear", []), (2, "SMALL", [(2, 2)]), (2, "Brand_7", [])]
    assert compile_query(0, "/order[//buyer]/line")[0].steps[0].next == [(0, 2)]


def test_worked_lists(spark):
    for start, want in P.LISTS_SQL.items():
        got = {tuple(r) for r in P.lists_table(start)(spark, "").collect()}
        assert got == set(want)
    assert [max(ix.build(spark, P.WORKED, s).lengths.values()) for s in ("first", "balanced")] == [3, 2]


def test_variants_and_engines_agree(spark, orders):
    want = None
    for start in ("first", "balanced"):
        index = ix.build(spark, list(enumerate(MIXED)), start)
        for how in ({"engine": "events"}, {"engine": "events", "screen": True}) + (({"engine": "sets", "screen": True},) if start == "balanced" else ({"engine": "sets"},)):
            got = pairs(filter_docs(orders, index, **how))
            want = got if want is None else want
            assert got == want, (start, how)
    index = ix.build(spark, list(enumerate(MIXED)), "first")
    assert pairs(baselines.scan_all(orders, index)) == want
    assert pairs(baselines.keyword_then_check(orders, index)) == want
    assert want <= pairs(screen.survivors(orders, index))


def test_built_in_xpath_agrees(spark, orders):
    index = ix.build(spark, list(enumerate(MIXED)), "balanced")
    body = markup.to_markup(orders)
    assert pairs(baselines.by_xpath(body, index)) == pairs(filter_docs(orders, index, engine="events"))


def test_doc_mode_holds_more(spark, orders):
    index = ix.build(spark, [(0, "/order/line[item//Brand_11]/vendor//ASIA")], "balanced")
    loose = pairs(filter_docs(orders, index, engine="sets", nested="doc"))
    assert pairs(filter_docs(orders, index, engine="sets")) <= loose == pairs(filter_docs(orders, index, engine="events", nested="doc"))


NAMES = st.sampled_from("abc")
TREE = st.recursive(st.tuples(NAMES, st.just([])), lambda kids: st.tuples(NAMES, st.lists(kids, max_size=3)), max_leaves=9)
PATH = st.lists(st.tuples(st.booleans(), st.sampled_from("abc*")), min_size=1, max_size=5).map(lambda xs: "".join(("//" if d else "/") + n for d, n in xs))


def flat(tree, out=None, level=1, path=""):
    out = [] if out is None else out
    me = len(out)
    path = f"{path}/{tree[0]}"
    out.append(None)
    for kid in tree[1]:
        flat(kid, out, level + 1, path)
    out[me] = (me, len(out), level, tree[0], {}, None, path)
    return out


@settings(max_examples=150, deadline=None)
@given(TREE, st.lists(PATH, min_size=1, max_size=8))
def test_automata_against_patterns(tree, paths):
    """Random trees with repeated names: both starts, with and without the screen, against regular expressions on label paths."""
    import re

    doc = flat(tree)
    queries = list(enumerate(paths))
    want = {q for q, p in queries if any(re.search(path_regex(compile_query(q, p)[0]), n[6]) for n in doc)}
    for start in ("first", "balanced"):
        index = ix.add(ix.StepIndex(None, start, "exact"), queries)
        for screened in (False, True):
            engine = events.Engine(events.index_parts(index), screened, "contextual")
            matched, n = engine.run([x[:6] for x in doc])
            assert matched == want
            assert n["entered"] <= n["touched"] <= len(paths)


def test_backtracking_between_siblings():
    doc = flat(("r", [("a", [("b", [])]), ("a", [("c", [])])]))
    index = ix.add(ix.StepIndex(None, "first", "exact"), [(0, "/r/a/b/c"), (1, "//a//a"), (2, "/r/a/c"), (3, "//b/c")])
    assert events.Engine(events.index_parts(index), False, "contextual").run([x[:6] for x in doc])[0] == {2}


def test_text_after_children_and_context(spark):
    docs = spark.createDataFrame([(1, "<a><b><c/>7</b><b><d/>9</b></a>"), (2, "<a><b>7<d/></b></a>"), (3, ""), (4, None)], "doc_id long, body string")
    nodes = markup.nodes(docs, "strict")
    index = ix.build(spark, [(0, "/a/b[.=7]/c"), (1, "/a/b[c]/d"), (2, "/a[b/c]/b/d"), (3, "/a/b[not(c)]/d")], "balanced")
    want = {(1, 0), (1, 2), (1, 3), (2, 3)}
    assert pairs(filter_docs(nodes, index, engine="sets")) == want == pairs(filter_docs(nodes, index, engine="events"))


def test_strict_and_lenient_agree(spark):
    body = '<?xml version="1.0"?><doc a="1 &lt; 2" b=\'x>y\'><para>Hello, <b>w</b>orld!</para><e/><!-- <z> --><para/></doc>'
    docs = spark.createDataFrame([(1, body), (2, "<a><b>x</b><a><b/></a></a>")], "doc_id long, body string")
    rows = lambda mode: sorted(map(str, markup.nodes(docs, mode).collect()))
    assert rows("strict") == rows("lenient") and len(rows("strict")) == 9
    bad = spark.createDataFrame([(1, "<a><b></a></b>"), (2, "<a/>"), (3, "<a>")], "doc_id long, body string")
    assert {r[0] for r in markup.ill_formed(bad).collect()} == {1, 3}


def test_index_changes_and_storage(spark, tmp_path):
    index = ix.build(spark, P.WORKED, "balanced")
    parts = ix.add(ix.build(spark, P.WORKED[:3], "balanced"), P.WORKED[3:])
    assert parts.starts == index.starts and parts.lengths == index.lengths
    assert 2 not in ix.remove(index, [2]).paths and sum(ix.remove(index, [2]).lengths.values()) == 7
    shards = ix.split(index, 3)
    assert [sorted(x.paths) for x in shards] == [[1, 2, 3], [4, 5, 6], [7, 8]] and {q: at for x in shards for q, at in x.starts.items()} == index.starts
    ix.save(index, str(tmp_path / "index"))
    assert ix.load(spark, str(tmp_path / "index")).starts == index.starts
    with pytest.raises(ValueError):
        ix.add(index, [(1, "/x")])
    steps = P.steps_table(P.WORKED)(spark, "")
    assert {r.query_id: r.seq for r in ix.choose_pivots_batched(spark, steps, 8).collect()} == index.starts
    assert {r.seq for r in ix.choose_pivots_batched(spark, steps, 1).collect()} == {1}


def test_generator(spark):
    guide = P.schema_guide()
    assert draw(guide, 50, 5) == draw(guide, 50, 5) and not any("related" in p for _, p in draw(guide, 200, 5))
    assert any("related" in p for _, p in draw(P.schema_guide(10), 200, 10))
    assert not any("*" in p for _, p in draw(guide, 200, 5))
    assert all(len(parse(p).steps) == 1 for _, p in draw(guide, 50, 1)) and all(len(parse(p).steps) == 2 for _, p in draw(guide, 50, 2))
    assert 0.6 < sum(p.count("*") for _, p in draw(guide, 300, 5, wild=0.8)) / sum(len(parse(p).steps) for _, p in draw(guide, 300, 5, wild=0.8)) < 0.95


def test_empty_cases(spark):
    none = spark.createDataFrame([], "doc_id long, pre int, fin int, level int, parent int, tag string, attrs map<string,string>, text string, label_path string")
    some = ix.build(spark, [(0, "/a"), (1, "/*/*")], "balanced")
    assert pairs(filter_docs(none, some, engine="sets")) == set() == pairs(filter_docs(none, some, engine="events"))
    docs = markup.nodes(spark.createDataFrame([(1, "<a/>")], "doc_id long, body string"))
    for engine in ("sets", "events", "paths"):
        assert pairs(filter_docs(docs, ix.build(spark, [], "first"), engine=engine)) == set()
        assert pairs(filter_docs(docs, some, engine=engine)) == {(1, 0)}


def test_sides_beyond_the_bound(spark, orders, monkeypatch):
    """Chunks of a broadcast, merged sides and shards of an index change nothing."""
    from pathsieve import sizes

    index = ix.build(spark, list(enumerate(MIXED)), "balanced")
    want = pairs(filter_docs(orders, index, engine="events"))
    assert pairs(events.filter_docs(orders, index, True, shard=9).selectExpr("doc_id", "explode(matched) AS query_id")) == want
    monkeypatch.setattr(sizes, "BROADCAST_BYTES", 2_000)
    assert len(sizes.chunks(list(range(5000)))) > 1 and sum(sizes.chunks(list(range(5000))), []) == list(range(5000))
    few = ix.build(spark, list(enumerate(MIXED[:8])), "balanced")
    plan = filter_docs(orders, few, engine="sets", screen=True)
    assert pairs(plan) == {(d, q) for d, q in want if q < 8}


def test_many_clauses(spark):
    """More than a thousand alternatives in one subscription stay its own."""
    many = " or ".join(f"({k} and not 5000)" for k in range(2000))
    subs = [(1, 7, many), (2, 8, "3 and not 4"), (3, 9, "not 3")]
    matches = spark.createDataFrame([(10, 3), (11, 3), (11, 5000), (12, 1999), (13, 4)], "doc_id long, query_id long")
    docs = spark.createDataFrame([(k,) for k in (10, 11, 12, 13, 14)], "doc_id long")
    got = {(r.doc_id, r.sub_id, r.user_id) for r in book.evaluate(matches, docs, subs).collect()}
    assert got == {(10, 1, 7), (12, 1, 7), (13, 1, 7), (10, 2, 8), (11, 2, 8), (12, 3, 9), (13, 3, 9), (14, 3, 9)}
    bodies = docs.selectExpr("doc_id", "repeat('x', 4) AS body")
    sent = book.unicast(book.evaluate(matches, docs, subs), bodies)
    assert tuple(measures.delivery_cost(sent).first()) == (8, 32)


def test_cdata_and_long_documents(spark):
    rows = [(1, "<a><![CDATA[1<b>2</b> &lt; <!-- k -->]]> &amp; 3 < 4</a>"), (2, "<r>" + "<a><b>t</b></a>" * 50_000 + "</r>"), (3, "<a>" * 200 + "x" + "</a>" * 200), (4, '<a "' * 30_000)]
    docs = spark.createDataFrame(rows, "doc_id long, body string")
    seen = {}
    for mode in ("strict", "lenient"):
        nodes = markup.nodes(docs, mode)
        seen[mode] = nodes.selectExpr("doc_id", "hash(pre, fin, level, parent, tag, text, label_path) AS h").groupBy("doc_id").agg({"*": "count", "h": "sum"}).orderBy("doc_id").collect()
        assert [r[0] for r in nodes.where("doc_id = 1").select("text").collect()] == ["1<b>2</b> &lt; <!-- k --> & 3 < 4"]
    assert seen["strict"] == seen["lenient"] and [r["count(1)"] for r in seen["strict"]] == [1, 100_001, 200]


def test_keywords_of_text(spark):
    index = ix.build(spark, [(0, "//p[.='two words']"), (1, "//p[contains(., 'cut in half')]"), (2, "//p[starts-with(., 'new be')]"), (3, "//p[contains(., 'word')]"), (4, "//p[.=7 or @k]")], "first")
    assert baselines.keywords_of(index) == [(0, ["'two", "'words", "p"]), (1, ["'in", "p"]), (2, ["'new", "p"]), (3, ["p"]), (4, ["p"])]
    docs = spark.createDataFrame([(1, "<p>two words</p>"), (2, "<p>uncut in halfway</p>"), (3, "<p>new beginnings</p>"), (4, "<p>swordfish</p>"), (5, "<p>7.0</p>"), (6, "<p k=''>twowords</p>")], "doc_id long, body string")
    nodes = markup.nodes(docs)
    want = {(1, 0), (1, 3), (2, 1), (3, 2), (4, 3), (5, 4), (6, 3), (6, 4)}
    assert pairs(baselines.keyword_then_check(nodes, index)) == want == pairs(baselines.scan_all(nodes, index)) == pairs(filter_docs(nodes, index, engine="sets"))


def test_as_of(spark):
    from pathsieve.operators.asof import as_of

    rows = spark.createDataFrame([(k, "ab"[k % 2], t) for k, t in enumerate((0, 5, 86_399, 86_400, 90_000, 500_000))], "id long, key string, s long").selectExpr("id", "key", "timestamp_seconds(s) AS ts")
    versions = spark.createDataFrame([("a", 0, 1), ("a", 86_399, 2), ("b", 10, 3), ("a", 86_399, 4)], "key string, s long, v long").selectExpr("key", "timestamp_seconds(s) AS since", "v")
    got = {r.id: r.v for r in as_of(rows, versions, "ts", "since", "key").collect()}
    assert got == {0: 1, 1: None, 2: 4, 3: 3, 4: 4, 5: 3}


def test_scratch_is_removed(spark):
    from pathsieve.scratch import Scratch, clean

    clean(spark)
    kept = Scratch(spark, "t").keep(spark.range(3))
    assert kept.count() == 3 and clean(spark) == 1
    with pytest.raises(Exception):
        kept.count()


def test_clauses():
    assert book.clauses("1 and not (2 or 3)") == [(frozenset({1}), frozenset({2, 3}))]
    assert book.clauses("1 and not 1") == []
    with pytest.raises(ValueError):
        book.clauses("1 and")


def test_shape_of_the_sweeps(spark, sf):
    from pathsieve.workload import experiments as X

    by = {}
    for name, theta in (("u", 0.0), ("s", 1.0)):
        for r in X.timed(spark, sf, X.Setting(name, 1000, theta=theta), P.schema_guide(), 20, 40):
            by[name, r["variant"]] = r
            assert r["ms"] > 0 and r["docs"] <= 40 and r["speedup"] > 0
    for t in "us":
        assert len({round(by[t, v]["matched"], 9) for v in X.VARIANTS}) == 1
        assert by[t, "M1"]["matched"] <= by[t, "M4"]["screened_in"] < by[t, "M2"]["touched"] < by[t, "M1"]["touched"]
        assert by[t, "M4"]["step_checks"] < by[t, "M1"]["step_checks"]
    assert by["s", "M1"]["touched"] > by["u", "M1"]["touched"] and by["s", "M2"]["longest_list"] < by["s", "M1"]["longest_list"] / 2


def test_confidence_rule():
    seen = iter([1.0, 1.0, 1.0])
    assert measures.repeat_until(lambda: next(seen))["runs"] == 3


def test_set_engine_plan(spark, sf):
    nodes = trees.order_tree(spark, sf)
    plan = filter_docs(nodes, ix.build(spark, P.numbered(P.H1), "balanced"), engine="paths")._jdf.queryExecution().toString()
    assert "Python" not in plan and "CartesianProduct" not in plan
