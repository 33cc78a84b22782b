"""Registered queries over the given tables, each with its DuckDB twin where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spanjoin import oracle as sql
from spanjoin.measure import counters
from spanjoin.operators import engines, layouts, search
from spanjoin.operators.encode import Index, as_events, count_words_only, number_large
from spanjoin.operators.joins import ALGORITHMS, brute, contained_in, content_classes, content_members, count_by_prefix, holds, layered_asof, merge_counters, multi_merge, same_content, seek_loop
from spanjoin.operators.relations import CHILD, EXACT, INSIDE, Relation, exact_join, exact_phrase, near, near_by_cells, phrase, root, translate
from spanjoin.path.execute import path_query, regular_by_iteration
from spanjoin.plans.durable import scratch, written
from spanjoin.workloads import SIMPLE, contains, corpus, encoded, rarest_word, statistics, table, work

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}

_LAYERS = {"sections": None}


def register(name: str, query: Query, oracle: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"two queries named {name}")
    QUERIES[name] = query
    if oracle:
        ORACLE_SQL[name] = oracle


def over(name: str, build: Callable[[Index], DataFrame]) -> Query:
    return lambda spark, sf_dir: build(corpus(spark, sf_dir, name))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = corpus(spark, sf_dir, "prose")
    return layered_asof(index.element("sent"), index.word("the"), layers=1)


# --- encoders, layouts, statistics ---------------------------------------------------------------

for _c in ("prose", "prose_meta", "sections", "chat", "catalog", "sessions", "trade_order", "trade_customer", "trade_nation"):
    register(f"enc_{_c}_elements", lambda s, d, c=_c: encoded(s, d, c).elements, f"{sql.CORPUS[_c]} {sql.ELEMENTS}")
    register(f"enc_{_c}_words", lambda s, d, c=_c: encoded(s, d, c).words, f"{sql.CORPUS[_c]} {sql.WORDS}")

_PROSE = sql.CORPUS["prose"]
register(
    "enc_words_numbering", over("prose", lambda x: count_words_only(x).words),
    f"{_PROSE} SELECT term, doc_id, row_number() OVER (PARTITION BY doc_id ORDER BY pos) AS pos, CAST(depth AS INT) AS depth FROM t",
)
register(
    "enc_words_numbering_elements", over("chat", lambda x: count_words_only(x).elements),
    f"""{sql.CORPUS["chat"]} SELECT e.term, e.doc_id, CAST(count(t.pos) FILTER (t.pos < e.start_pos) AS BIGINT) AS start_pos, CAST(count(t.pos) FILTER (t.pos < e.end_pos) + 1 AS BIGINT) AS end_pos,
        CAST(e.depth AS INT) AS depth FROM e LEFT JOIN t ON e.doc_id = t.doc_id GROUP BY e.term, e.doc_id, e.start_pos, e.end_pos, e.depth""",
)
for _n, _c in (("prose", "prose"), ("trade", "trade_nation")):
    register(f"enc_large_{_n}_elements", over(_c, lambda x: number_large(as_events(x), 1 << 10).elements), f"{sql.CORPUS[_c]} {sql.ELEMENTS}")
    register(f"enc_large_{_n}_words", over(_c, lambda x: number_large(as_events(x), 1 << 10).words), f"{sql.CORPUS[_c]} {sql.WORDS}")
register("check_postings", over("sections", layouts.check_postings), "SELECT CAST(0 AS BIGINT) AS doc_id, '' AS rule, CAST(0 AS BIGINT) AS example WHERE false")
register("layout_cover", over("chat", lambda x: layouts.layout_cover(x.words)), f"{sql.CORPUS['chat']} {sql.WORDS}")
register("layout_two_col", over("prose", lambda x: layouts.fetch(*layouts.layout_two_col(x.words), "thing")), f"{_PROSE} {sql.WORDS} WHERE term = 'thing'")
register(
    "layout_packed", over("chat", lambda x: layouts.unpack(layouts.layout_packed(x, 64))),
    f"""{sql.CORPUS["chat"]} SELECT term, doc_id, CAST(start_pos AS BIGINT) AS start_pos, CAST(end_pos AS BIGINT) AS end_pos, CAST(depth AS INT) AS depth FROM e
        UNION ALL SELECT term, doc_id, CAST(pos AS BIGINT), NULL, CAST(depth AS INT) FROM t""",
)
_STATS = """SELECT term, kind, CAST(sum(n) AS BIGINT) AS postings, count(*) AS docs, max(n) AS max_per_doc
    FROM (SELECT term, 'element' AS kind, doc_id, count(*) AS n FROM e GROUP BY ALL UNION ALL SELECT term, 'word', doc_id, count(*) FROM t GROUP BY ALL) GROUP BY term, kind"""
register("index_stats", over("prose", layouts.index_stats), f"{_PROSE} {_STATS}")
register(
    "corpus_stats", over("prose", layouts.corpus_stats),
    f"""{_PROSE} SELECT (SELECT count(DISTINCT term) FROM e) AS distinct_elements, (SELECT count(DISTINCT term) FROM t) AS distinct_words,
        (SELECT count(*) FROM e) AS total_elements, (SELECT count(*) FROM t) AS total_words""",
)


def _refreshed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations with the first turn taken away replace their postings."""
    old = corpus(spark, sf_dir, "chat")
    from spanjoin.operators.encode import encode_chat

    changed = encode_chat(table(spark, sf_dir, "conversations").where("turn > 0"))
    return layouts.refresh_index(old.words, changed.words)


register(
    "refresh_index", _refreshed,
    f"""WITH full_t AS ({sql.CORPUS["chat"]} {sql.WORDS}), new_t AS ({sql.CORPUS["chat"].replace("FROM conversations", "FROM (SELECT * FROM conversations WHERE turn > 0)")} {sql.WORDS})
        SELECT * FROM full_t WHERE doc_id NOT IN (SELECT doc_id FROM new_t) UNION ALL SELECT * FROM new_t""",
)


# --- occurrence relations -------------------------------------------------------------------------


def relation_query(name: str, c: str, outer: tuple[str, str], inner: tuple[str, str], relation: Relation, test: str, join=multi_merge) -> None:
    def lists(x: Index, side: tuple[str, str]) -> DataFrame:
        return x.element(side[1]) if side[0] == "e" else x.word(side[1])

    register(name, over(c, lambda x: join(lists(x, outer), lists(x, inner), relation)), sql.pairs(c, outer[1], inner[1], test, outer[0], inner[0]))


def _e(term: str) -> tuple[str, str]:
    return ("e", term)


def _w(term: str) -> tuple[str, str]:
    return ("w", term)


relation_query("rel_inside_word", "prose", _e("sent"), _w("the"), INSIDE, "inside")
relation_query("rel_inside_elem", "prose", _e("para"), _e("sent"), INSIDE, "inside")
relation_query("rel_inside_elem_chat", "chat", _e("turn"), _e("line"), INSIDE, "inside")
relation_query("rel_inside_elem_trade", "trade_customer", _e("customer"), _e("item"), INSIDE, "inside")
relation_query("rel_inside_elem_nested", "sections", _e("section"), _e("section"), INSIDE, "inside")
relation_query("rel_inside_word_nested", "sections", _e("section"), _w("thing"), INSIDE, "inside")
relation_query("rel_child_word", "trade_order", _e("order"), _w("o"), CHILD, "child")
relation_query("rel_child_elem", "sections", _e("section"), _e("para"), CHILD, "child")
relation_query("rel_child_elem_catalog", "catalog", _e("entry"), _e("brand"), CHILD, "child")
relation_query("rel_exact_word", "prose", _e("sent"), _w("the"), EXACT, "exact", lambda o, i, _: exact_join(o, i))
relation_query("rel_exact_word_chat", "chat", _e("role"), _w("user"), EXACT, "exact", lambda o, i, _: exact_join(o, i))
relation_query("rel_exact_elem", "sections", _e("section"), _e("para"), EXACT, "exact", lambda o, i, _: exact_join(o, i))
for _order, _test in (("strict", "i.a - o.a BETWEEN 1 AND 2"), ("weak", "i.a - o.a BETWEEN 0 AND 2"), ("any", "abs(i.a - o.a) <= 2 AND i.a <> o.a")):
    relation_query(f"rel_near_{_order}", "prose", _w("of"), _w("the"), near(2, _order), _test, near_by_cells)
    relation_query(f"rel_near_{_order}_merge", "prose", _w("of"), _w("the"), near(2, _order), _test, multi_merge)
relation_query("rel_near_elem_gap", "chat", _e("role"), _e("line"), near(3, "strict", True), "i.a - o.b BETWEEN 1 AND 3", near_by_cells)
relation_query("w_near_1", "prose", _w("of"), _w("the"), near(1, "strict"), "i.a - o.a = 1", near_by_cells)
relation_query("w_fit", "prose", _e("sent"), _w("the"), EXACT, "exact", lambda o, i, _: exact_join(o, i))
register("rel_contained_in", over("prose", lambda x: contained_in(x.word("idiot"), x.element("para"))), sql.pairs("prose", "para", "idiot", "inside"))
register("rel_root", over("prose", lambda x: root(x.elements)), f"{_PROSE} {sql.ELEMENTS} WHERE depth = 0")
_OUTER = "SELECT o.doc_id, o.term AS outer_term, CAST(o.a AS BIGINT) AS o_start, CAST(o.b AS BIGINT) AS o_end, CAST(o.depth AS INT) AS o_depth"
_THE = "FROM o LEFT JOIN (SELECT o.doc_id, o.a, count(*) AS n FROM o JOIN i ON o.doc_id = i.doc_id WHERE i.a > o.a AND i.a < o.b GROUP BY o.doc_id, o.a) m ON o.doc_id = m.doc_id AND o.a = m.a"
_SENT_THE = f"{_PROSE}{sql.sides('sent', 'the')}"
register("rel_count", over("prose", lambda x: count_by_prefix(x.element("sent"), x.word("the"))), f"{_SENT_THE} {_OUTER}, CAST(coalesce(m.n, 0) AS BIGINT) AS matches {_THE}")
register("rel_semi", over("prose", lambda x: holds(x.element("sent"), x.word("the"))), f"{_SENT_THE} {_OUTER} {_THE} WHERE m.n > 0")
register("rel_anti", over("prose", lambda x: holds(x.element("sent"), x.word("the"), False)), f"{_SENT_THE} {_OUTER} {_THE} WHERE m.n IS NULL")
_CONTENTS = f"""{sql.CORPUS["catalog"]}, nm AS MATERIALIZED (SELECT doc_id, start_pos, end_pos FROM e WHERE term = 'name'),
    c AS MATERIALIZED (SELECT nm.doc_id, nm.start_pos, string_agg(t.term, ' ' ORDER BY t.pos) AS content FROM nm JOIN t ON nm.doc_id = t.doc_id WHERE t.pos > nm.start_pos AND t.pos < nm.end_pos GROUP BY ALL)"""
register(
    "rel_same_content", over("catalog", lambda x: same_content(x.element("name"), x.element("name"), x.words)),
    f"""{_CONTENTS} SELECT l.doc_id AS l_doc, CAST(l.start_pos AS BIGINT) AS l_start, r.doc_id AS r_doc, CAST(r.start_pos AS BIGINT) AS r_start, l.content FROM c l JOIN c r ON l.content = r.content""",
)
register(
    "rel_same_content_classes", over("catalog", lambda x: content_classes(x.element("name"), x.element("name"), x.words)),
    f"""{_CONTENTS}, s AS (SELECT content, count(*) AS n, min(doc_id) AS d FROM c GROUP BY content)
        SELECT s.content, n AS l_count, n AS r_count, d AS l_doc, CAST(c.start_pos AS BIGINT) AS l_start, d AS r_doc, CAST(c.start_pos AS BIGINT) AS r_start FROM s JOIN c ON c.doc_id = s.d AND c.content = s.content""",
)
register(
    "rel_same_content_members", over("catalog", lambda x: content_members(x.element("name"), x.words)),
    f"""{_CONTENTS} SELECT doc_id, CAST(start_pos AS BIGINT) AS start_pos, content, first_value(doc_id) OVER w AS class_doc, CAST(first_value(start_pos) OVER w AS BIGINT) AS class_start
        FROM c WINDOW w AS (PARTITION BY content ORDER BY doc_id, start_pos ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)""",
)
register(
    "q5_phrase", over("prose", lambda x: phrase([x.word("of"), x.word("the")])),
    f"""{_PROSE}{sql.sides("of", "the", "w")} SELECT o.doc_id, CAST(o.a AS BIGINT) AS pos, CAST(i.a AS BIGINT) AS end_pos, CAST(o.depth AS INT) AS depth
        FROM o JOIN i ON o.doc_id = i.doc_id AND o.a + 1 = i.a WHERE o.depth = i.depth""",
)
register(
    "q5_exact_phrase", over("catalog", lambda x: exact_phrase(x.element("name"), [x.word("small"), x.word("widget")])),
    f"""{sql.CORPUS["catalog"]}{sql.sides("small", "widget", "w")}, p AS MATERIALIZED (SELECT o.doc_id, o.a AS a, i.a AS b FROM o JOIN i ON o.doc_id = i.doc_id AND o.a + 1 = i.a)
        SELECT e.term, e.doc_id, CAST(e.start_pos AS BIGINT) AS start_pos, CAST(e.end_pos AS BIGINT) AS end_pos, CAST(e.depth AS INT) AS depth
        FROM e JOIN p ON p.doc_id = e.doc_id AND p.a = e.start_pos + 1 AND p.b = e.end_pos - 1 WHERE e.term = 'name'""",
)


def _translated(relation: Relation, outer: str, inner: str, outer_kind: str = "e") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        x = corpus(spark, sf_dir, "prose")
        x.elements.createOrReplaceTempView("element_postings")
        x.words.createOrReplaceTempView("word_postings")
        text = translate(relation, "element_postings" if outer_kind == "e" else "word_postings")
        return spark.sql(text, args={"outer_term": outer, "inner_term": inner})

    return run


for _n, _r, _o, _k, _t in (("inside", INSIDE, "sent", "e", "inside"), ("child", CHILD, "sent", "e", "child"), ("exact", EXACT, "sent", "e", "exact"), ("near", near(2), "of", "w", "i.a - o.a BETWEEN 1 AND 2")):
    register(
        f"sql_{_n}", _translated(_r, _o, "the", _k),
        f"{_PROSE}{sql.sides(_o, 'the', _k)} SELECT o.doc_id, CAST(o.a AS BIGINT) AS o_start, CAST(o.b AS BIGINT) AS o_end, CAST(i.a AS BIGINT) AS i_pos FROM o JOIN i ON o.doc_id = i.doc_id WHERE {sql.TESTS.get(_t, _t)}",
    )


# --- join algorithms on one workload, and the workloads ------------------------------------------

_WS3 = sql.pairs("prose", "sent", "thing", "inside")
for _a, _f in ALGORITHMS.items():
    register(f"join_{_a}", over("prose", lambda x, f=_f: f(x.element("sent"), x.word("thing"))), _WS3)
register("join_multi_merge_cursor", over("prose", lambda x: multi_merge(x.element("sent"), x.word("thing"), mode="cursor")), _WS3)
register("join_multi_merge_words_outer", over("prose", lambda x: multi_merge(x.element("sent"), x.word("thing"), mode="cursor", side="words")), _WS3)
register("join_multi_merge_shorter", over("prose", lambda x: multi_merge(x.element("sent"), x.word("thing"), mode="cursor", side="shorter")), _WS3)
for _s in ("elements", "words"):
    for _i in ("cover", "two_col"):
        register(f"join_seek_loop_{_s}_{_i}", over("prose", lambda x, s=_s, i=_i: seek_loop(x.element("sent"), x.word("thing"), index=i, side=s)), _WS3)
register("join_seek_loop_nested", over("sections", lambda x: seek_loop(x.element("section"), x.word("thing"), side="words")), sql.pairs("sections", "section", "thing", "inside"))
register("join_seek_loop_elements", over("sections", lambda x: seek_loop(x.element("section"), x.element("para"), CHILD)), sql.pairs("sections", "section", "para", "child", "e", "e"))
register("join_multi_merge_words_outer_vector", over("prose", lambda x: multi_merge(x.element("sent"), x.word("thing"), side="words")), _WS3)
register("join_brute", over("prose", lambda x: brute(x.element("headline"), x.word("idiot"))), sql.pairs("prose", "headline", "idiot", "inside"))
register("join_list_engine", over("prose", lambda x: engines.ListEngine(layouts.layout_packed(x)).merge("sent", "thing")), _WS3)
register("join_native_cover", over("prose", lambda x: engines.native_cover(x.elements, x.words, "sent", "thing")), _WS3)
register("join_native_two_col", over("prose", lambda x: engines.native_two_col(layouts.layout_two_col(x.element("sent")), layouts.layout_two_col(x.word("thing")), "sent", "thing")), _WS3)
register("join_chosen", over("prose", lambda x: engines.contains(layouts.index_stats(x), x.elements, x.words, "sent", "thing", layers=1)), _WS3)  # statistics made on the spot


def _coupled(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = corpus(spark, sf_dir, "prose")
    good = table(spark, sf_dir, "labels").where("quality = 1 AND toxic = 0").select("doc_id")
    return engines.coupled(engines.ListEngine(layouts.layout_packed(x)), "sent", "thing", good)[0]


_MIX2 = f"SELECT * FROM ({_WS3}) WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1 AND toxic = 0)"
register("join_coupled", _coupled, _MIX2)
register("measure_boundary_rows", lambda s, d: engines.coupled(engines.ListEngine(layouts.layout_packed(corpus(s, d, "prose"))), "sent", "thing", table(s, d, "labels"))[1], f"SELECT count(*) AS boundary_rows FROM ({_WS3})")


def _run_simple(w, spark: SparkSession, sf_dir: str) -> DataFrame:
    return contains(spark, sf_dir, w)


for _n, _wl in SIMPLE.items():
    register(_n, partial(_run_simple, _wl), sql.pairs(_wl.corpus, _wl.element, _wl.word, "inside"))


def _wd4(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = corpus(spark, sf_dir, "prose")
    return engines.contains(statistics(spark, sf_dir, "prose"), x.elements, x.words, "sent", rarest_word(x) or "", layers=1)


register(
    "wd4", _wd4,
    f"""{_PROSE}, once AS MATERIALIZED (SELECT term, min(doc_id) AS doc_id, min(pos) AS a, min(depth) AS depth FROM t WHERE regexp_full_match(term, '[a-z]{{5,9}}') GROUP BY term HAVING count(*) = 1),
        o AS MATERIALIZED {sql.side("e", "sent")}, held AS MATERIALIZED (SELECT once.term FROM once JOIN o ON once.doc_id = o.doc_id WHERE once.a > o.a AND once.a < o.b),
        i AS MATERIALIZED (SELECT doc_id, term, a, a AS b, depth FROM once WHERE term = (SELECT min(term) FROM held))
        {sql.JOINED} WHERE {sql.TESTS["inside"]}""",
)


# --- measures -------------------------------------------------------------------------------------

_NPAIRS = "SELECT CAST(coalesce(sum(e * t), 0) AS BIGINT) AS doc_pairs FROM (SELECT doc_id, count(*) AS e FROM {o} GROUP BY 1) JOIN (SELECT doc_id, count(*) AS t FROM {i} GROUP BY 1) USING (doc_id)"
for _n in ("ws3", "wd3", "wg2", "wg3", "wg6"):
    _wl = SIMPLE[_n]
    register(
        f"measure_doc_pairs_{_n}", over(_wl.corpus, lambda x, w=_wl: counters.doc_pairs(x.element(w.element), x.word(w.word))),
        f"{sql.CORPUS[_wl.corpus]}{sql.sides(_wl.element, _wl.word)} {_NPAIRS.format(o='o', i='i')}",
    )
_WS3_LISTS = f"{_PROSE}{sql.sides('sent', 'thing')}"
#: Matches and, once for each outer row that has a later inner row in its document, the test that ends its scan.
_WORK = """, mt AS MATERIALIZED (SELECT o.doc_id, o.a, count(*) FILTER (i.a > o.a AND i.a < o.b) AS n, max(CASE WHEN i.a >= o.b THEN 1 ELSE 0 END) AS stop,
    count(*) FILTER (i.a <= o.a) AS low FROM o JOIN i ON o.doc_id = i.doc_id GROUP BY o.doc_id, o.a, o.b)"""
_TESTS_SQL = f"{_WS3_LISTS}{_WORK} SELECT CAST(coalesce(sum(n + stop), 0) AS BIGINT) AS merge_tests FROM mt"
for _mode in ("vector", "cursor"):
    register(f"measure_merge_tests_{_mode}", over("prose", lambda x, m=_mode: merge_counters(x.element("sent"), x.word("thing"), mode=m).agg(F.sum("merge_tests").alias("merge_tests"))), _TESTS_SQL)
register("measure_merge_tests_closed", over("prose", lambda x: counters.merge_tests_closed(x.element("sent"), x.word("thing"))), _TESTS_SQL)
# One bucket: all documents in one list, so that a twin can rank rows of it.
register(
    "measure_merge_work", over("prose", lambda x: counters.merge_work(x.element("sent"), x.word("thing"), buckets=1).select("n_outer", "n_inner", "result_rows", "merge_tests", "seek_tests", "avg_record_seek", "avg_scan")),
    f"""{_WS3_LISTS}{_WORK}, pt AS (SELECT doc_id, a, 0 AS k FROM i UNION ALL SELECT doc_id, a, 1 FROM o),
        pl AS (SELECT doc_id, a, k, sum(1 - k) OVER (ORDER BY doc_id, a, k) AS low FROM pt),
        sk AS (SELECT low, lag(low, 1, 0) OVER (ORDER BY doc_id, a) AS before FROM pl WHERE k = 1),
        z AS (SELECT (SELECT count(*) FROM o) AS n_outer, (SELECT count(*) FROM i) AS n_inner, (SELECT coalesce(sum(n), 0) FROM mt) AS result_rows, (SELECT coalesce(sum(n + stop), 0) FROM mt) AS merge_tests,
            (SELECT coalesce(sum(low - before), 0) FROM sk) AS seek_tests)
        SELECT CAST(n_outer AS BIGINT) AS n_outer, CAST(n_inner AS BIGINT) AS n_inner, CAST(result_rows AS BIGINT) AS result_rows, CAST(merge_tests AS BIGINT) AS merge_tests, CAST(seek_tests AS BIGINT) AS seek_tests,
            round(CAST(seek_tests AS DOUBLE) / n_outer, 6) AS avg_record_seek, round(CAST(result_rows + n_outer AS DOUBLE) / n_outer, 6) AS avg_scan FROM z""",
)
register(
    "measure_term_counts", over("prose", lambda x: counters.term_counts(x.element("sent"), x.word("thing"), layered_asof(x.element("sent"), x.word("thing"), layers=1))),
    f"{_WS3_LISTS} SELECT (SELECT count(*) FROM o) AS n_outer, (SELECT count(*) FROM i) AS n_inner, (SELECT count(*) FROM o JOIN i ON o.doc_id = i.doc_id WHERE {sql.TESTS['inside']}) AS result_rows",
)
register(
    "measure_selectivity_class", over("prose", lambda x: counters.selectivity_class(layouts.index_stats(x))),
    f"""{_PROSE}, st AS ({_STATS}), cuts AS (SELECT kind, quantile_cont(postings, 1/3) AS a, quantile_cont(postings, 2/3) AS b FROM st GROUP BY kind)
        SELECT term, kind, postings, CASE WHEN postings <= a THEN 'small' WHEN postings <= b THEN 'medium' ELSE 'large' END AS size_class FROM st JOIN cuts USING (kind)""",
)
register("measure_same_rows", over("prose", lambda x: counters.same_rows(multi_merge(x.element("sent"), x.word("idiot")), layered_asof(x.element("sent"), x.word("idiot"), layers=1))), f"SELECT *, '' AS side FROM ({_WS3}) WHERE false")


def _formulas(spark: SparkSession, _: str) -> DataFrame:
    worst, mean = counters.index_seek_len(4)
    return spark.createDataFrame([(worst, mean, round(counters.bindout_bound(21, 809, 36), 6))], "worst_seek double, mean_seek double, bindout_ms double")


register("measure_formulas", _formulas, "SELECT 32.0::DOUBLE AS worst_seek, 16.0::DOUBLE AS mean_seek, round(21.0::DOUBLE / 809 * 36, 6) AS bindout_ms")


#: The three classes of query whose cache use the reference studies: a large answer, a tiny inner list, an outer row for each document.
CACHE_STUDY = {"large_result": "wd3", "tiny_inner": "wd1", "one_outer_each": "wg1"}


def _caches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cache model of the merge and of seeking, over the whole lists of the three queries."""
    parts = []
    for name, workload in CACHE_STUDY.items():
        w = SIMPLE[workload]
        x = corpus(spark, sf_dir, w.corpus)
        parts.append(counters.cache_counts(x.element(w.element), x.word(w.word)).select(F.lit(name).alias("query"), "*"))
    return parts[0].union(parts[1]).union(parts[2])


register("measure_cache_model", _caches)


def _seeks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes, tests, seek and scan lengths of every workload, the shorter list outside for the index."""
    parts, known = [], {}
    for c in {w.corpus for w in SIMPLE.values()}:
        terms = [t for w in SIMPLE.values() if w.corpus == c for t in (w.element, w.word)]
        known |= {(c, r["kind"], r["term"]): r["postings"] for r in statistics(spark, sf_dir, c).where(F.col("term").isin(terms)).collect()}
    for name, w in SIMPLE.items():
        x = corpus(spark, sf_dir, w.corpus)
        words_outer = known.get((w.corpus, "word", w.word), 0) < known.get((w.corpus, "element", w.element), 0)
        work = counters.merge_work(x.element(w.element), x.word(w.word), words_outer=words_outer)
        parts.append(work.select(F.lit(name).alias("query"), F.lit("words" if words_outer else "elements").alias("index_outer"), "*"))
    return reduce(DataFrame.union, parts)


register("measure_index_seek", _seeks)
register(
    "measure_work_by_query", lambda s, d: work(s, d, SIMPLE),
    " UNION ALL ".join(
        f"""SELECT '{n}' AS query, * FROM ({sql.CORPUS[w.corpus]}{sql.sides(w.element, w.word)}, pt AS (SELECT doc_id, a AS x, 1 AS turn, 1 AS w, 0 AS o, 0 AS c FROM i UNION ALL SELECT doc_id, a, 2, 0, 1, 0 FROM o UNION ALL SELECT doc_id, b, 0, 0, 0, 1 FROM o),
        pl AS (SELECT doc_id, turn, sum(w) OVER (PARTITION BY doc_id ORDER BY x, turn ROWS UNBOUNDED PRECEDING) AS seen, sum(w) OVER (PARTITION BY doc_id) AS total FROM pt)
        SELECT (SELECT count(*) FROM o) AS n_outer, (SELECT count(*) FROM i) AS n_inner, CAST(coalesce(sum(CASE turn WHEN 0 THEN seen WHEN 2 THEN -seen END), 0) AS BIGINT) AS result_rows,
            CAST(coalesce(sum(CASE turn WHEN 0 THEN seen + CASE WHEN total > seen THEN 1 ELSE 0 END WHEN 2 THEN -seen END), 0) AS BIGINT) AS merge_tests FROM pl)"""
        for n, w in SIMPLE.items()
    ),
)


def _plans(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = corpus(spark, sf_dir, "prose")
    rows = [(n, ",".join(counters.plan_shape(f(x.element("sent"), x.word("thing"))))) for n, f in ALGORITHMS.items()]
    return spark.createDataFrame(rows, "algorithm string, nodes string")


register("measure_plan_shape", _plans)


def _sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of the documents, of their packed lists and of their posting tables, in this engine's formats."""
    x = corpus(spark, sf_dir, "prose")
    base = scratch(spark, "sizes")
    layouts.layout_packed(x).write.mode("overwrite").parquet(f"{base}/packed")
    for name, rows in (("elements", x.elements), ("words", x.words)):
        layouts.layout_cover(rows, f"{base}/{name}")
    found = counters.sizes(spark, f"{sf_dir}/documents.parquet", f"{base}/packed", [f"{base}/elements", f"{base}/words"])
    return spark.createDataFrame([(k, float(v)) for k, v in found.items()], "what string, value double")


register("measure_sizes", _sizes)


def _times(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hot times of the merge, the equality merge and the windows on one workload, each over the merge's, and the CPU share."""
    x = corpus(spark, sf_dir, "prose")
    outer, inner = written(x.element("sent"), "outer"), written(x.word("thing"), "inner")
    plans = {"multi_merge": multi_merge(outer, inner), "equi_merge": ALGORITHMS["equi_merge"](outer, inner), "layered_asof": layered_asof(outer, inner, layers=1)}
    ms = {n: counters.elapsed_ms(p, runs=1) for n, p in plans.items()}
    share = counters.cpu_share(spark)
    return spark.createDataFrame([(n, v, counters.ratio(v, ms["multi_merge"]), share) for n, v in ms.items()], "algorithm string, ms double, by_merge double, cpu_share double")


register("measure_times", _times)


# --- path queries and complex workloads -----------------------------------------------------------

_LAST = "doc_id, term, CAST(start_pos AS BIGINT) AS start_pos, CAST(end_pos AS BIGINT) AS end_pos, CAST(depth AS INT) AS depth"


def path(name: str, c: str, text: str, oracle: str, **options) -> None:
    register(name, over(c, lambda x: path_query(x, text, **options)), f"{sql.CORPUS[c]}{'' if oracle.startswith(',') else ' '}{oracle}")


_META = sql.CORPUS["prose_meta"]
_SRC3 = "x.doc_id IN (SELECT o.doc_id FROM o JOIN i ON o.doc_id = i.doc_id AND o.a + 1 = i.a AND o.b - 1 = i.a WHERE o.depth = 1)"
path("q1_root_predicate", "prose_meta", "/document[source='src3']//sent", f"{sql.sides('source', 'src3')} SELECT {_LAST} FROM e x WHERE term = 'sent' AND {_SRC3}")
def _holding(name: str, element: str, word: str) -> str:
    """Steps: the elements of a name that hold a word, by document and start."""
    return f"""{name}_w AS MATERIALIZED {sql.side("w", word)}, {name}_e AS MATERIALIZED {sql.side("e", element)},
        {name} AS MATERIALIZED (SELECT DISTINCT o.doc_id, o.a FROM {name}_e o JOIN {name}_w i ON o.doc_id = i.doc_id WHERE i.a > o.a AND i.a < o.b)"""


register(
    "q2_boolean_near", over("prose_meta", lambda x: path_query(x, "/document[//sent/('of' NOT 'the') AND near('of', 'the') <= 5]")),
    f"""{_META}, {_holding("ho", "sent", "of")}, {_holding("ht", "sent", "the")},
        close AS MATERIALIZED (SELECT DISTINCT a.doc_id FROM ho_w a JOIN ht_w b ON a.doc_id = b.doc_id WHERE abs(a.a - b.a) <= 5)
        SELECT {_LAST} FROM e WHERE term = 'document' AND doc_id IN (SELECT doc_id FROM (SELECT * FROM ho EXCEPT SELECT * FROM ht)) AND doc_id IN (SELECT doc_id FROM close)""",
)
path("q2_not", "prose", "/document['of' AND NOT 'the']", f"SELECT {_LAST} FROM e x WHERE term = 'document' AND doc_id IN (SELECT doc_id FROM t WHERE term = 'of') AND doc_id NOT IN (SELECT doc_id FROM t WHERE term = 'the')")
register(
    "q2b_or", over("prose", lambda x: path_query(x, "//para['idiot' OR ('heed' AND 'thing')]")),
    f"""{_PROSE}, {_holding("hi", "para", "idiot")}, {_holding("hh", "para", "heed")}, {_holding("ht", "para", "thing")},
        k AS MATERIALIZED (SELECT * FROM hi UNION SELECT * FROM (SELECT * FROM hh INTERSECT SELECT * FROM ht))
        SELECT e.doc_id, e.term, CAST(e.start_pos AS BIGINT) AS start_pos, CAST(e.end_pos AS BIGINT) AS end_pos, CAST(e.depth AS INT) AS depth FROM e JOIN k ON e.doc_id = k.doc_id AND e.start_pos = k.a""",
)
path("q2b_not_path", "sections", "/document[NOT section]", f"SELECT {_LAST} FROM e x WHERE term = 'document' AND doc_id NOT IN (SELECT doc_id FROM e WHERE term = 'section')")
#: Elements of one name with the number of sections around them, by a running count of open sections.
_UNDER = """, pt AS (SELECT doc_id, start_pos AS x, CASE WHEN term = 'section' THEN 1 ELSE 0 END AS step, term, start_pos, end_pos, depth, 1 AS o FROM e
        UNION ALL SELECT doc_id, end_pos, -1, NULL, NULL, NULL, NULL, 0 FROM e WHERE term = 'section'),
    un AS MATERIALIZED (SELECT doc_id, term, start_pos, end_pos, depth, o, sum(step) OVER (PARTITION BY doc_id ORDER BY x ROWS UNBOUNDED PRECEDING) AS n FROM pt)"""
for _n, _rep, _low, _high in (("star", "*", 0, 9), ("plus", "+", 1, 9), ("opt", "?", 0, 1)):
    path(f"q3_regular_{_n}", "sections", f"document/section{_rep}/para", f"{_UNDER} SELECT {_LAST} FROM un WHERE o = 1 AND term = 'para' AND n = depth - 1 AND depth - 1 BETWEEN {_low} AND {_high}")
#: Two repeats in a row with something to refuse: paragraphs below two sections or more, one or both of them named in the path.
path("q3b_two_repeats", "sections", "document/section+/para*/sent", f"{_UNDER} SELECT {_LAST} FROM un WHERE o = 1 AND term = 'sent' AND n >= 1")
path("q3b_repeat_and_option", "sections", "document/section?/para+/sent", f"{_UNDER} SELECT {_LAST} FROM un WHERE o = 1 AND term = 'sent' AND n <= 1")
path("q4_contrast", "sections", "document/section//para", f"SELECT {_LAST} FROM e x WHERE term = 'para' AND depth >= 2")
register(
    "q3_by_iteration", over("sections", lambda x: regular_by_iteration(x, x.element("document"), "section", "para", 1)),
    f"{sql.CORPUS['sections']} SELECT {_LAST} FROM e WHERE term = 'para' AND depth >= 2",
)
path("q6_exact", "chat", "//turn[role='assistant']/line", f"""{sql.sides("role", "assistant")}, r AS MATERIALIZED (SELECT o.doc_id, o.b FROM o JOIN i ON o.doc_id = i.doc_id AND o.a + 1 = i.a AND o.b - 1 = i.a)
    SELECT x.doc_id, term, CAST(start_pos AS BIGINT) AS start_pos, CAST(end_pos AS BIGINT) AS end_pos, CAST(depth AS INT) AS depth FROM e x JOIN r ON r.doc_id = x.doc_id AND r.b + 1 = x.start_pos WHERE term = 'line'""")
path("q_count", "prose", "//headline", "SELECT count(*) AS n FROM e WHERE term = 'headline'", output="count")
path("q_exists", "prose", "//nothing_like_this", "SELECT false AS found", output="exists")
path(
    "q_outer", "prose", "//para/sent",
    f"""{sql.sides("para", "sent", "e", "e")} SELECT DISTINCT o.doc_id, o.term, CAST(o.a AS BIGINT) AS start_pos, CAST(o.b AS BIGINT) AS end_pos, CAST(o.depth AS INT) AS depth
        FROM o JOIN i ON o.doc_id = i.doc_id WHERE i.a > o.a AND i.b < o.b""", output="outer",
)

_SPOKEN = f"""{sql.CORPUS["chat"]}, g AS MATERIALIZED {sql.side("e", "turn")}, {_holding("ln", "line", "the")}, nm AS MATERIALIZED {sql.side("w", "assistant")}, ro AS MATERIALIZED {sql.side("e", "role")},
    said AS MATERIALIZED (SELECT ro.doc_id, ro.a FROM ro JOIN nm ON ro.doc_id = nm.doc_id AND ro.a + 1 = nm.a AND ro.b - 1 = nm.a),
    gs AS MATERIALIZED (SELECT DISTINCT g.doc_id, g.a, g.b FROM g JOIN said ON g.doc_id = said.doc_id WHERE said.a > g.a AND said.a < g.b),
    ls AS MATERIALIZED (SELECT DISTINCT ln.doc_id, ln.a FROM ln JOIN gs ON ln.doc_id = gs.doc_id WHERE ln.a > gs.a AND ln.a < gs.b)
    SELECT e.term, e.doc_id, CAST(e.start_pos AS BIGINT) AS start_pos, CAST(e.end_pos AS BIGINT) AS end_pos, CAST(e.depth AS INT) AS depth FROM e JOIN ls ON e.doc_id = ls.doc_id AND e.start_pos = ls.a"""
register("w_spoken_line", over("chat", lambda x: search.lines_said_by(x, "turn", "role", "assistant", "line", "the")), _SPOKEN)
_KINDS = ("headline", "lead", "sent")
register(
    "w_near", over("prose", lambda x: search.names_close(x, x.elements.where(F.col("term").isin(*_KINDS)), "of", "the", 2)),
    f"""{_PROSE}{sql.sides("of", "the", "w")}, s AS MATERIALIZED (SELECT * FROM e WHERE depth = 2), p AS MATERIALIZED (SELECT o.doc_id, o.a AS a, i.a AS b FROM o JOIN i ON o.doc_id = i.doc_id WHERE i.a - o.a BETWEEN 0 AND 2)
        SELECT s.doc_id, s.term, CAST(s.start_pos AS BIGINT) AS start_pos, CAST(s.end_pos AS BIGINT) AS end_pos, CAST(p.a AS BIGINT) AS first_pos, CAST(p.b AS BIGINT) AS second_pos
        FROM p JOIN s ON s.doc_id = p.doc_id WHERE p.a > s.start_pos AND p.b < s.end_pos""",
)


def _cite(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Items, each with its one part reference, that cite an entry of the wanted brand."""
    trade, catalog = corpus(spark, sf_dir, "trade_order"), corpus(spark, sf_dir, "catalog")
    return search.joined_search(trade, "item", "partref", catalog, "entry", "key", ("brand", "brand#6"))


register(
    "w_cite", _cite,
    f"""{sql.CORPUS["trade_order"]}, im AS MATERIALIZED {sql.side("e", "item")}, rf AS MATERIALIZED {sql.side("e", "partref")},
        ky AS MATERIALIZED (SELECT rf.doc_id, rf.a, t.term FROM rf JOIN t ON t.doc_id = rf.doc_id AND t.pos = rf.a + 1 JOIN part ON t.term = 'p' || p_partkey WHERE lower(p_brand) = 'brand#6')
        SELECT im.doc_id, CAST(im.a AS BIGINT) AS p_start, CAST(im.b AS BIGINT) AS p_end, ky.term AS content FROM ky JOIN im ON im.doc_id = ky.doc_id WHERE ky.a > im.a AND ky.a < im.b""",
)
register(
    "w_mix1_catalog", lambda s, d: search.mixed_search(corpus(s, d, "catalog"), "name", table(s, d, "part").select(F.split("p_name", " ")[0].alias("first"), F.split("p_name", " ")[1].alias("second")).distinct(), ["first", "second"]),
    "SELECT DISTINCT split_part(p_name, ' ', 1) AS first, split_part(p_name, ' ', 2) AS second FROM part",
)
#: Sentence-level elements and the words that they hold, for words that a list names: a running last open element of the document.
_PLACED = """sn AS MATERIALIZED (SELECT doc_id, start_pos, end_pos, term FROM e WHERE depth = 2{which}),
    pw AS MATERIALIZED (SELECT doc_id, pos, term FROM t WHERE term IN (SELECT w FROM nw)),
    mg AS (SELECT doc_id, start_pos AS x, start_pos, end_pos, NULL AS w FROM sn UNION ALL SELECT doc_id, pos, NULL, NULL, term FROM pw),
    la AS (SELECT doc_id, x, w, last_value(start_pos IGNORE NULLS) OVER v AS s, last_value(end_pos IGNORE NULLS) OVER v AS f FROM mg WINDOW v AS (PARTITION BY doc_id ORDER BY x ROWS UNBOUNDED PRECEDING)),
    pl AS MATERIALIZED (SELECT DISTINCT doc_id, s AS start_pos, w AS term FROM la WHERE w IS NOT NULL AND x < f)"""
register(
    "w_mix1_prose", lambda s, d: search.mixed_search(corpus(s, d, "prose"), "sent", table(s, d, "part").select(F.split("p_name", " ")[0].alias("first"), F.split("p_name", " ")[1].alias("second")).distinct(), ["first", "second"]),
    f"""{_PROSE}, n AS MATERIALIZED (SELECT DISTINCT split_part(p_name, ' ', 1) AS first, split_part(p_name, ' ', 2) AS second FROM part), nw AS (SELECT first AS w FROM n UNION SELECT second FROM n),
        {_PLACED.format(which=" AND term = 'sent'")}
        SELECT DISTINCT first, second FROM n JOIN pl a ON a.term = first JOIN pl b ON b.term = second AND a.doc_id = b.doc_id AND a.start_pos = b.start_pos""",
)
register(
    "w_mix2", lambda s, d: search.filter_by_table(_run_simple(SIMPLE["ws3"], s, d), table(s, d, "labels").where("quality = 1 AND toxic = 0")), _MIX2,
)


def _mix3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sentence-level elements that hold the first two words of a benchmark item, counted by item."""
    from spanjoin.functions.text import tokens

    x = corpus(spark, sf_dir, "prose")
    items = table(spark, sf_dir, "benchmark").select("item_id", tokens(F.col("text")).alias("w")).where("size(w) >= 2").select("item_id", F.col("w")[0].alias("first"), F.col("w")[1].alias("second"))
    sents = Index(x.elements.where(F.col("term").isin(*_KINDS)).withColumn("term", F.lit("any")), x.words)
    return search.mixed_search(sents, "any", items.where("first <> second"), ["first", "second"], distinct=False).groupBy("item_id").agg(F.count("*").alias("elements"))


register(
    "w_mix3", _mix3,
    f"""{_PROSE}, bw AS (SELECT item_id, {sql.words_of("text")} AS w FROM benchmark), n AS MATERIALIZED (SELECT item_id, w[1] AS first, w[2] AS second FROM bw WHERE len(w) >= 2 AND w[1] <> w[2]),
        nw AS (SELECT first AS w FROM n UNION SELECT second FROM n), {_PLACED.format(which="")},
        d AS MATERIALIZED (SELECT DISTINCT first, second FROM n), dc AS MATERIALIZED (SELECT first, second, count(*) AS elements FROM d JOIN pl a ON a.term = first JOIN pl c ON c.term = second AND a.doc_id = c.doc_id AND a.start_pos = c.start_pos GROUP BY ALL)
        SELECT item_id, elements FROM n JOIN dc USING (first, second)""",
)
register(
    "w_mix4", lambda s, d: corpus(s, d, "prose").word("thing").join(table(s, d, "embeddings"), F.col("doc_id") == F.col("vec_id")).groupBy("label").agg(F.count("*").alias("postings")),
    f"{_PROSE} SELECT label, count(*) AS postings FROM t JOIN embeddings ON doc_id = vec_id WHERE term = 'thing' GROUP BY label",
)
register(
    "q_ranked_tfidf", over("prose", lambda x: search.ranked(x, ["thing", "heed", "idiot"], 10)),
    f"""{_PROSE}, f AS (SELECT term, doc_id, count(*) AS tf FROM t WHERE term IN ('thing', 'heed', 'idiot') GROUP BY ALL), n AS (SELECT count(DISTINCT doc_id) AS d FROM t), q AS (SELECT term, count(*) AS df FROM f GROUP BY term)
        SELECT doc_id, round(sum(tf * ln(d / df)), 6) AS score FROM f JOIN q USING (term) CROSS JOIN n GROUP BY doc_id ORDER BY score DESC, doc_id LIMIT 10""",
)
register(
    "q_ranked_bm25", over("prose", lambda x: search.ranked(x, ["thing", "heed", "idiot"], 10, "bm25")),
    f"""{_PROSE}, f AS (SELECT term, doc_id, count(*) AS tf FROM t WHERE term IN ('thing', 'heed', 'idiot') GROUP BY ALL), z AS (SELECT doc_id, count(*) AS size FROM t GROUP BY doc_id), n AS (SELECT count(*) AS d, avg(size) AS mean FROM z),
        q AS (SELECT term, count(*) AS df FROM f GROUP BY term)
        SELECT doc_id, round(sum(ln(1 + (d - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * size / mean))), 6) AS score FROM f JOIN q USING (term) JOIN z USING (doc_id) CROSS JOIN n
        GROUP BY doc_id ORDER BY score DESC, doc_id LIMIT 10""",
)
