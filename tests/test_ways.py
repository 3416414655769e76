"""Judging by ways: equal to the engines over whole documents, and no node is stored, shuffled or ranked for it."""

import pytest

from pathsieve import baselines
from pathsieve.index import build as ix
from pathsieve.match import ways
from pathsieve.match.filter import filter_docs
from pathsieve.operators import trees
from pathsieve.plans import queries as P


def pairs(df):
    rows = [tuple(r) for r in df.collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("engine", ["sets", "events"])
def test_pieces_equal_whole_documents(spark, sf, engine):
    """Filters on the root, on lines and on texts, the rank of a line among them, with the marks worked out by the tree or from the nodes."""
    paths = P.numbered([*P.H1, *P.H4, *P.H4T, "/order/line[@n=2 and not(@flag='N')]/item", "//*[@flag='R']/vendor", "/*/*/*"])
    index = ix.build(spark, paths, "balanced")
    want = pairs(filter_docs(trees.order_tree(spark, sf), index, engine="events"))
    tests = ways.marked(index)[1]
    assert pairs(filter_docs(trees.order_pieces(spark, sf, tests=tests), index, engine == "events", engine, pieces=True)) == want
    if engine == "events":
        assert pairs(filter_docs(trees.order_pieces(spark, sf), index, engine=engine, pieces=True)) == want


def test_odd_documents(spark):
    """Names that are missing, empty documents, repeated names and many levels."""
    one = lambda i, level, tag: {"pre": i, "fin": i + 1, "level": level, "tag": tag, "attrs": None, "text": None}
    docs = [(1, [one(0, 1, "a"), one(1, 2, None), one(2, 3, "b"), one(3, 2, "a")]), (2, []), (3, [one(i, i + 1, "a") for i in range(40)]), (4, [one(0, 1, "b")])]
    docs = spark.createDataFrame(docs, "doc_id long, nodes array<struct<pre:int,fin:int,level:int,tag:string,attrs:array<struct<key:string,value:string>>,text:string>>")
    index = ix.build(spark, [(1, "/a/*/b"), (2, "//a//a"), (3, "/" + "/".join("*" * 40)), (4, "b"), (5, "/b/*")], "balanced")
    want = {(1, 1), (1, 2), (1, 4), (3, 2), (3, 3), (4, 4)}
    assert pairs(filter_docs(docs, index, engine="events")) == want == pairs(filter_docs(docs, index, engine="sets"))


def test_memory_is_emptied(spark, sf, monkeypatch):
    """A worker that forgets its ways at every batch still finds all."""
    import numpy as np
    import pyarrow as pa

    monkeypatch.setattr(ways, "REMEMBERED", 1)
    known = ways.Ways(lambda names: {len(names)}, {1: 0, 2: 1})
    for _ in range(3):
        got = known.number(pa.array([1, 2, 1, 2]), pa.array(["a", "b", "a", "c"]))
        doc, column = known.matches(got, np.array([0, 0, 1, 1]), 2)
        assert list(zip(doc.tolist(), column.tolist())) == [(0, 0), (0, 1), (1, 0), (1, 1)]


def test_nested_paths_are_refused(spark, sf):
    index = ix.build(spark, [(1, "/order[line]/buyer")])
    with pytest.raises(ValueError):
        filter_docs(trees.order_pieces(spark, sf), index, engine="events", pieces=True)
    with pytest.raises(ValueError):
        ways.filter_docs(trees.order_pieces(spark, sf), index)


def test_plans_at_size(spark, sf):
    """No rank where none is asked for, no related parts at depth 5, lines shuffled by order alone, no function per node."""
    index = ix.build(spark, P.numbered(P.H4))
    pieces = ways.outlines(trees.order_pieces(spark, sf, tests=ways.marked(index)[1], ranked=False), ways.marked(index)[1])
    assert "Window" not in plan(pieces) and "lambda" not in plan(pieces)
    sales = plan(ways.outlines(trees.sale_documents(spark, sf, 5, tests=[]), []))
    assert sales.count("part.parquet") <= 1 and "r_partkey" not in sales and "named_struct" not in sales


def test_registered_queries_judge_by_ways(spark, sf, monkeypatch):
    """The registered variants meet each way, not each document: fewer runs of the engine than documents."""
    made = []
    monkeypatch.setattr(ways, "judged", lambda docs, *rest: made.append(docs) or spark.createDataFrame([], "doc_id long, matched array<long>"))
    registered = P.registry()[0]
    for name in ("match_first_events", "match_balanced_screened_events", "match_generated_T0_W0_first", "match_generated_T1_W80_balanced_screened"):
        registered[name](spark, sf)
    assert len(made) == 4


def test_keywords_of_ways(spark, sf):
    """Candidates by the names and marks of ways, in pieces: the answers of the engine over whole documents; a query without keywords among them."""
    index = ix.build(spark, P.numbered([*P.H1, *P.H4, "/*/*/*", "/order[not(@status='F') or @total>400000]/buyer"]), "first")
    got = baselines.keyword_then_check_ways(trees.order_pieces(spark, sf, tests=ways.marked(index)[1]), index, pieces=True)
    assert pairs(got) == pairs(filter_docs(trees.order_tree(spark, sf), index, engine="events"))


def test_twigs_equal_whole_documents(spark, sf):
    """Trees as twigs, filters among them, with all names and with those asked for only; the sums tallied by the worker."""
    index = ix.build(spark, P.numbered(["/sale/line[@flag='R']//ASIA", "//qty[.<10]", "/sale", "//*/*/*/*", "//nosuch", "/sale/*/balance[.<0]", "//placed/*/M10"]), "balanced")
    tests = ways.marked(index)[1]
    want = pairs(filter_docs(trees.sale_documents(spark, sf, 5, tests=tests), index, engine="events"))
    for names in (None, ways.wanted(index)):
        assert pairs(filter_docs(trees.sale_twigs(spark, sf, 5, tests, names), index, engine="events")) == want
        rows = {r["query_id"]: (r["docs"], r["total"], r["folded"]) for r in ways.totals(trees.sale_twigs(spark, sf, 5, tests, names), index).collect()}
        for q in index.paths:
            ids, folded = [d for d, k in want if k == q], 0
            for d in ids:
                folded ^= d
            assert rows.get(q, (0, 0, 0)) == (len(ids), sum(ids), folded)


def test_tally_of_wide_ids_and_missing_twigs(spark):
    """Sums within a batch beyond 64 bits that cancel out, a missing twig and a document without a match."""
    top = (1 << 63) - 1
    docs = spark.createDataFrame([(top, "a\x02b", None), (top, "a", "b"), (-top, "a", None), (-top, None, "b"), (5, None, None)], "doc_id long, w0 string, w1 string").coalesce(1)
    got = ways.totals(docs, ix.build(spark, [(1, "/a"), (2, "//b"), (3, "/b/*")])).collect()
    assert {tuple(r) for r in got} == {(1, 3, top, top ^ top ^ -top), (2, 3, top, top ^ top ^ -top)}


def test_generated_sets_send_sums_only(spark, sf):
    """A query's sums come from the workers: no document's matches, which may be most of the query set, are sent or unfolded."""
    got = P.registry()[0]["match_generated_T0_W80_first"](spark, sf)
    assert "Generate" not in plan(got) and "docs#" in plan(got).split("MapInArrow")[1].split("\n")[0]


def test_set_engine_joins_once(spark, sf):
    """The second pass of the set engine reads the twigs kept by the first, not the tables again."""
    got = P.registry()[0]["match_attr_filter_walk"](spark, sf)
    assert "lineitem.parquet" not in got._jdf.queryExecution().executedPlan().toString() and "orders.parquet" not in got.inputFiles()
    assert not any(f.endswith("lineitem.parquet") for f in got.inputFiles())


def test_query_sets_follow_the_tables(spark, sf, tmp_path):
    """Steps, lists, keys and skew are of the queries that the given tables hold, not of a set written down in the code."""
    registered = P.registry()[0]
    for table in P.interests.TABLES:
        rows = trees.read(spark, sf, table)
        (rows.limit(1) if table in ("lineitem", "orders") else rows).write.parquet(f"{tmp_path}/{table}.parquet")
    for name in ("steps_worked_example", "steps_hand_set", "steps_next_sets", "index_first_lists", "index_balanced_lists", "screen_keys", "measure_list_skew", "measure_list_profile"):
        few, all_ = registered[name](spark, str(tmp_path)).collect(), registered[name](spark, sf).collect()
        assert few and sorted(few) != sorted(all_)
    keys = registered["screen_keys"](spark, str(tmp_path)).collect()
    assert len(keys) == 3 and {r["query_id"] for r in keys} == {1, 2, 3}
