from collections import Counter

import pytest
from pyspark.sql import functions as F

from spanjoin.measure import counters
from spanjoin.operators import engines
from spanjoin.operators.encode import Index, count_words_only
from spanjoin.operators.joins import ALGORITHMS, _descend, brute, contained_in, content_classes, count_by_prefix, holds, layered_asof, merge_counters, multi_merge, same_content, seek_loop, sweep
from spanjoin.operators.layouts import check_postings, layout_packed, unpack
from spanjoin.operators.relations import CHILD, EXACT, INSIDE, RESULT, Relation, exact_join, near, near_by_cells
from tests.trees import index, number, random_trees

# Positions as the reference's example tuples give them.
BOOK = ("book", [("title", ["w3", "w4", "w5", "w6"]), ("chapter", [("head", ["w10", "w11", "w12"]), ("part", [("note", ["w16", "w17", "w18", "w19"])])])])


def rows(df):
    return sorted(map(tuple, df.select(*RESULT).collect()))


@pytest.fixture(scope="module")
def book(spark):
    return index(spark, number(BOOK))


@pytest.fixture(scope="module")
def wild(spark):
    x = index(spark, random_trees())
    return Index(x.elements.cache(), x.words.cache())


def test_example_tuples(book):
    spans = {r["term"]: (r["start_pos"], r["end_pos"], r["depth"]) for r in book.elements.collect()}
    assert spans == {"book": (1, 23, 0), "title": (2, 7, 1), "chapter": (8, 22, 1), "head": (9, 13, 2), "part": (14, 21, 2), "note": (15, 20, 3)}
    assert multi_merge(book.element("book"), book.element("head")).count() == 1
    assert multi_merge(book.element("book"), book.element("title"), CHILD).count() == 1
    assert multi_merge(book.element("book"), book.element("head"), CHILD).count() == 0
    assert exact_join(book.element("part"), book.element("note")).count() == 1
    assert exact_join(book.element("book"), book.elements).count() == 0
    assert near_by_cells(book.word("w3"), book.word("w4"), near(1)).count() == 1
    assert near_by_cells(book.word("w3"), book.word("w6"), near(2)).count() == 0
    assert near_by_cells(book.word("w3"), book.word("w6"), near(3)).count() == 1


@pytest.mark.parametrize("relation", [INSIDE, CHILD, EXACT], ids=str)
@pytest.mark.parametrize("inner", ["u", "a"])
def test_all_algorithms_agree(wild, relation, inner):
    outer = wild.element("a")
    other = wild.word(inner) if inner in "uvwxyz" else wild.element(inner)
    wanted = rows(brute(outer, other, relation))
    assert wanted or relation is EXACT
    for name, join in ALGORITHMS.items():
        assert rows(join(outer, other, relation)) == wanted, name
    for side in ("elements", "words", "shorter"):
        for mode in ("cursor", "vector"):
            assert rows(multi_merge(outer, other, relation, mode=mode, side=side)) == wanted, (side, mode)
        for kind in ("cover", "two_col"):
            assert rows(seek_loop(outer, other, relation, kind, side)) == wanted, (side, kind)
    assert rows(contained_in(other, outer, relation)) == wanted
    assert rows(multi_merge(outer, other, relation, buckets=1)) == wanted
    assert rows(exact_join(outer, other)) == rows(brute(outer, other, EXACT))


@pytest.mark.parametrize("relation", [near(1), near(3), near(3, "weak"), near(2, "any"), near(0, "weak"), near(0), near(2, "strict", True), near(2, "any", True)], ids=str)
def test_distances_agree(wild, relation):
    for left, right in ((wild.word("u"), wild.word("v")), (wild.word("u"), wild.word("u")), (wild.element("b"), wild.word("u"))):
        wanted = rows(brute(left, right, relation))
        assert rows(near_by_cells(left, right, relation)) == wanted
        assert rows(multi_merge(left, right, relation)) == wanted
        assert rows(multi_merge(left, right, relation, side="words")) == wanted
        for side in ("elements", "words"):
            assert rows(seek_loop(left, right, relation, side=side)) == wanted, side


def test_distance_is_monotone_and_symmetric(wild):
    u, v = wild.word("u"), wild.word("v")
    assert set(rows(multi_merge(u, v, near(2)))) <= set(rows(multi_merge(u, v, near(3))))
    forward = {(r[0], r[2], r[6]) for r in rows(multi_merge(u, v, near(2)))}
    back = {(r[0], r[6], r[2]) for r in rows(multi_merge(v, u, near(2)))}
    assert {(r[0], r[2], r[6]) for r in rows(multi_merge(u, v, near(2, "any")))} == forward | back


def test_direct_children_between_deeper_rows(spark):
    x = index(spark, number(("o", [("m", ["x"]), "x", ("m", ["x"]), "x"])))
    for name, join in ALGORITHMS.items():
        assert join(x.element("o"), x.word("x"), CHILD).count() == 2, name


def test_document_borders(spark):
    first = number(("d", [("o", ["x"]), "x", ("o", ["y"])]), 1)
    number(("d", ["x", ("o", ["x"])]), 2, first)
    x = index(spark, first)
    for name, join in ALGORITHMS.items():
        assert join(x.element("o"), x.word("x")).count() == 2, name
    assert rows(multi_merge(x.element("o"), x.word("x"), mode="cursor")) == rows(brute(x.element("o"), x.word("x")))


def test_edges(spark):
    x = index(spark, number(("a", [("a", []), ("a", ["w"]), ("a", ["w", "w"])])))
    for name, join in ALGORITHMS.items():
        assert join(x.element("a"), x.element("a")).count() == 3, name
        assert join(x.element("none"), x.word("w")).count() == 0, name
        assert join(x.element("a"), x.word("none")).count() == 0, name
    with pytest.raises(ValueError):
        near(-1)
    with pytest.raises(ValueError):
        Relation("beside")


def test_prefix_counts_equal_group_counts(wild):
    pairs = brute(wild.element("a"), wild.word("u")).groupBy("doc_id", "o_start").count()
    got = {(r["doc_id"], r["o_start"]): r["matches"] for r in count_by_prefix(wild.element("a"), wild.word("u")).collect()}
    wanted = {(r["doc_id"], r["o_start"]): r["count"] for r in pairs.collect()}
    assert {k: v for k, v in got.items() if v} == wanted
    assert holds(wild.element("a"), wild.word("u")).count() + holds(wild.element("a"), wild.word("u"), False).count() == wild.element("a").count()


def test_invariants(spark, wild):
    assert check_postings(wild).count() == 0
    crossing = Index(spark.createDataFrame([("a", 1, 1, 3, 0), ("b", 1, 2, 4, 1)], "term string, doc_id long, start_pos long, end_pos long, depth int"), wild.words.limit(0))
    gap = Index(spark.createDataFrame([("a", 1, 1, 5, 0)], "term string, doc_id long, start_pos long, end_pos long, depth int"), wild.words.limit(0))
    assert "depth" in {r["rule"] for r in check_postings(crossing).collect()}
    assert "dense" in {r["rule"] for r in check_postings(gap).collect()}


def test_counting_words_only_keeps_nesting(wild):
    other = count_words_only(wild)
    assert multi_merge(other.element("a"), other.word("u")).count() == multi_merge(wild.element("a"), wild.word("u")).count()


def test_counters(wild):
    closed = merge_counters(wild.element("a"), wild.word("u")).agg(F.sum("merge_tests"), F.sum("seek_tests"), F.sum("result_rows"), F.sum("n_outer")).first()
    literal = merge_counters(wild.element("a"), wild.word("u"), mode="cursor").agg(F.sum("merge_tests"), F.sum("seek_tests"), F.sum("result_rows"), F.sum("n_outer")).first()
    assert closed == literal
    pairs = counters.doc_pairs(wild.element("a"), wild.word("u")).first()[0]
    assert closed[0] <= pairs and closed[0] <= closed[2] + closed[3]
    assert counters.merge_tests_closed(wild.element("a"), wild.word("u")).first()[0] == closed[0]


def test_descents_count_each_comparison():
    """A descent through pages finds the place of a binary search and never takes more comparisons than its levels allow."""
    import numpy as np

    rng = np.random.default_rng(0)
    for n, fanout in ((1, 4), (5, 4), (1000, 16), (70_000, 256)):
        keys = np.sort(rng.integers(0, 10**6, n))
        wanted = rng.integers(0, 10**6, 200)
        done = _descend(keys, wanted, fanout, after=True)
        levels = max(1, int(np.ceil(np.log(n) / np.log(fanout))) if n > 1 else 1)
        assert (done >= 1).all() and done.max() <= levels * (int(np.log2(fanout)) + 1)
    one = _descend(np.arange(255), np.arange(255), 256, after=True)
    assert one.min() >= 7 and one.max() == 8


def test_index_work_of_the_printed_shapes(spark):
    """Seeks from a short list into a long one are few and long; the merge's record seeks from the long list are short."""
    words = [("w", d, 10 * k + 5, 1) for d in range(3) for k in range(0, 1000, 500)]
    spans = [("e", d, 10 * k + 1, 10 * k + 9, 0) for d in range(3) for k in range(1000)]
    e = spark.createDataFrame(spans, "term string, doc_id long, start_pos long, end_pos long, depth int")
    w = spark.createDataFrame(words, "term string, doc_id long, pos long, depth int")
    by_words, by_elements = (counters.merge_work(e, w, words_outer=x, buckets=1).first() for x in (True, False))
    assert by_words["result_rows"] == by_elements["result_rows"] == 6
    assert by_words["avg_index_scan"] == 2 and by_words["avg_index_seek"] > 8  # one element and the stop
    assert by_elements["avg_record_seek"] < 1 and by_elements["avg_index_seek"] >= 2


def test_content_classes(wild):
    left, right = wild.element("a"), wild.element("b")
    pairs = Counter(r["content"] for r in same_content(left, right, wild.words).collect())
    classes = {r["content"]: r["l_count"] * r["r_count"] for r in content_classes(left, right, wild.words).collect()}
    assert pairs and classes == pairs


def test_large_documents_are_numbered_in_ranges(spark, wild):
    from spanjoin.operators.encode import as_events, number_large

    events = as_events(wild).withColumn("seq", F.col("seq") * 3)  # gaps do not matter
    for chunk in (7, 1 << 16):
        x = number_large(events, chunk)
        for got, wanted in ((x.elements, wild.elements), (x.words, wild.words)):
            assert sorted(map(tuple, got.select(*wanted.columns).collect())) == sorted(map(tuple, wanted.collect()))


def test_hubs_are_spread(spark, monkeypatch):
    """A hub's edges under several keys give the same components."""
    from spanjoin.plans import components as module

    edges = [(0, i) for i in range(1, 400)] + [(1000 + i, 1001 + i) for i in range(60)] + [(5, 1000)] + [(3000, 3001)]
    frame = spark.createDataFrame(edges, "a long, b long")
    monkeypatch.setattr(module, "HUB_EDGES", 20)
    got = {r["node"]: r["component"] for r in module.components(frame).collect()}
    assert {v for k, v in got.items() if k < 2000} == {0} and got[3001] == 3000 and len(got) == 463


def test_uniform_corpus_pairs(spark):
    """Equal documents: pairs are documents x elements x words, as in the printed generated-data rows."""
    all_rows = ([], [])
    for doc in range(5):
        number(("d", [("e", ["w"] * 4)] * 3), doc, all_rows)
    x = index(spark, all_rows)
    assert counters.doc_pairs(x.element("e"), x.word("w")).first()[0] == 5 * 3 * 12
    assert 134900 // 50 * 55142 == 148773116 and 701000 // 50 * 165424 == 2319244480


def test_printed_arithmetic():
    assert counters.index_seek_len(4) == (32, 16)
    bound = counters.bindout_bound(21, 809, 36)
    assert abs(bound - 0.93) < 0.01 and bound / 259 < 0.01


def test_chooser_on_the_printed_sizes():
    sizes = {"QS1": (90, 277), "QS2": (107833, 277), "QS3": (107833, 3231), "QS4": (107833, 1), "QD1": (654, 55), "QD2": (4188, 712), "QD3": (287513, 6363), "QD4": (287513, 3), "QG1": (50, 1000), "QG2": (134900, 55142), "QG3": (701000, 165424), "QG4": (50, 82712), "QG5": (701000, 17)}
    assert {q for q, n in sizes.items() if engines.choose(*n) == "seek_loop"} == {"QS2", "QS4", "QD4", "QG4", "QG5"}
    assert {q for q, n in sizes.items() if engines.shorter_record_seek(*n)} == {"QS1", "QD1", "QD2", "QG1", "QG2", "QG3"}
    assert engines.choose(10, 10, exists_only=True) == "count_by_prefix"
    assert engines.choose(10, 10, largest_document=10**9) == "dyadic"
    assert engines.choose(10**8, 10**7, documents=25, tasks=1000) == "layered_asof" and engines.choose(10**10, 10**8, documents=25, tasks=1000) == "dyadic"


def test_cache_model_favours_the_merge():
    outer, inner = [(i * 10, i * 10 + 9) for i in range(2000)], list(range(1, 20000, 3))
    merge, seek = (counters.cache_model(t(outer, inner), l1=128) for t in (counters.merge_trace, counters.seek_trace))
    assert merge["l1_misses"] < seek["l1_misses"] and merge["l1_accesses"] < seek["l1_accesses"]


def test_packed_lists(wild):
    lists = layout_packed(wild, 16)
    assert unpack(lists).count() == wild.elements.count() + wild.words.count()
    assert max(len(r["postings"]) for r in lists.collect()) <= 16
    engine = engines.ListEngine(lists)
    assert rows(engine.merge("a", "u")) == rows(brute(wild.element("a"), wild.word("u")))


def test_plans(wild):
    assert "SortMergeJoin" in counters.plan_shape(ALGORITHMS["equi_merge"](wild.element("a"), wild.word("u")))
    assert "ShuffledHashJoin" in counters.plan_shape(ALGORITHMS["equi_hash"](wild.element("a"), wild.word("u")))
    shape = counters.plan_shape(layered_asof(wild.element("a"), wild.word("u"), layers=1))
    assert "Window" in shape and not {"MapInArrow", "ArrowEvalPython", "FlatMapCoGroupsInArrow"} & set(shape)
    assert shape.count("Exchange") == 1
    with pytest.raises(ValueError):
        sweep(wild.element("a"), wild.word("u"), near(1))


def test_generated_corpus(spark):
    from spanjoin.workloads import zipf_corpus

    x = zipf_corpus(spark, 12)
    assert check_postings(x).count() == 0
    assert x.elements.count() == 12 * 40 and x.words.count() == 12 * 160
    top = [r["count"] for r in x.words.groupBy("term").count().orderBy(F.desc("count")).limit(2).collect()]
    assert top[0] > 1.2 * top[1]
    assert rows(layered_asof(x.element("e0"), x.word("w0"))) == rows(brute(x.element("e0"), x.word("w0")))


def _numbered(x, elements, words):
    from spanjoin.workloads import listed

    return listed(x, elements, words)


@pytest.mark.parametrize("piece", [3, 7, 1 << 20])
def test_work_of_many_queries_in_one_pass(wild, piece):
    """The counters of the merge, also where documents are counted in pieces, a list in many queries and a list empty."""
    elements, words = ["a", "b", "none"], ["u", "v", "nothing"]
    queries = [(e, w) for e in range(3) for w in range(3, 6)]
    got = {r["query"]: tuple(r)[1:] for r in counters.work_by_query(_numbered(wild, elements, words), queries, piece).collect()}
    for n, (e, w) in enumerate(queries):
        wanted = counters.merge_work(wild.element(elements[e]), wild.word(words[w - 3]))
        assert got[n] == tuple(wanted.select("n_outer", "n_inner", "result_rows", "merge_tests").first()), (e, w)
    assert any(x[2] for x in got.values())


def test_work_needs_no_stored_corpus(spark, sf, monkeypatch, tmp_path):
    """Workloads are counted from their lists: no corpus is written whole, and what was written is dropped."""
    import os

    from spanjoin import workloads
    from spanjoin.plans.durable import tables
    from spanjoin.queries import QUERIES

    os.symlink(sf, tmp_path / "sf")  # a path that no query has stored

    def refused(*_):
        raise AssertionError("a whole corpus was written")

    monkeypatch.setattr(workloads, "stored", refused)
    before = tables()
    got = QUERIES["measure_work_by_query"](spark, str(tmp_path / "sf")).collect()
    assert len(got) == len(workloads.SIMPLE) and tables() == before


def test_trade_rows_serve_every_fan_in(spark, sf):
    """Rows made once give the postings of each kind of document, customers without a nation included."""
    from spanjoin.operators.encode import encode_trade, trade_rows
    from spanjoin.workloads import table

    customer, orders, lineitem, part, nation = (table(spark, sf, t) for t in ("customer", "orders", "lineitem", "part", "nation"))
    customer = customer.withColumn("c_nationkey", F.when(F.col("c_custkey") % 5 > 0, F.col("c_nationkey")))
    shared = trade_rows(customer, orders, lineitem, part)
    for fanin in ("order", "customer", "nation"):
        a, b = (encode_trade(customer, orders, lineitem, part, nation, fanin, rows) for rows in (None, shared))
        for x, y in ((a.elements, b.elements), (a.words, b.words)):
            assert x.count() and counters.same_rows(x, y).isEmpty(), fanin


def test_content_members_stand_for_all_pairs(wild, monkeypatch):
    """Joining members by class gives the pairs of the same list, also where a content is heavy."""
    from spanjoin.operators.joins import content_members
    from spanjoin.plans import skew

    left = wild.element("a")
    wanted = sorted(map(tuple, same_content(left, left, wild.words).collect()))
    for least in (skew.LEAST_ROWS, 2):
        monkeypatch.setattr(skew.join_counted, "__defaults__", (least, skew.MOST_KEYS))
        found = [tuple(r) for r in content_members(left, wild.words).collect()]
        assert len(found) < len(wanted) and len({r[:2] for r in found}) == len(found)
        assert sorted((a[0], a[1], b[0], b[1], a[2]) for a in found for b in found if a[3:] == b[3:]) == wanted
