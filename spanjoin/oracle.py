"""DuckDB SQL that encodes each corpus by itself (window ranks over path keys) and joins by plain inequalities."""

from __future__ import annotations

_LAST = 1000000000
_CHARS = r'[^ \t\r\n\f.,;:!?"()<>]+'


def words_of(text: str) -> str:
    return f"regexp_extract_all(lower({text}), '{_CHARS}')"


def _unnest(source: str, keys: str, array: str, item: str, index: str) -> str:
    return f"SELECT {keys}, unnest({array}) AS {item}, generate_subscripts({array}, 1) AS {index} FROM {source}"


_PROSE = f"""
    docs AS (SELECT doc_id, source, lang, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
    ln AS ({_unnest("docs", "doc_id", "ls", "line", "li")}),
    sa AS (SELECT doc_id, li, string_split(line, '. ') AS ss FROM ln),
    se AS ({_unnest("sa", "doc_id, li", "ss", "sent", "si")}),
    wa AS (SELECT doc_id, li, si, {words_of("sent")} AS ws FROM se),
    wo AS ({_unnest("wa", "doc_id, li, si", "ws", "term", "wi")}),
"""
_SENT = "CASE WHEN si > 1 THEN 'sent' WHEN li = 1 THEN 'headline' ELSE 'lead' END"

#: Levels of a path as columns; one that a path has not sorts before all that it could have.
_KEYS = ("k1", "k2", "k3", "k4", "k5")
_NONE = -_LAST


def _levels(path: str) -> str:
    return ", ".join(f"coalesce({path}[{n}], {_NONE}) AS {k}" for n, k in enumerate(_KEYS, 1))


_NUMBERED = f"""
    ev AS (SELECT doc_id, term, depth, 1 AS border, path AS node, path AS key FROM nodes UNION ALL SELECT doc_id, term, depth, 1, path, list_append(path, {_LAST}) FROM nodes
        UNION ALL SELECT doc_id, term, depth, 0, path, path FROM points),
    lv AS (SELECT doc_id, term, depth, border, {_levels("key")}, {", ".join(f"coalesce(node[{n}], {_NONE}) AS n{n}" for n in range(1, 6))} FROM ev),
    num AS MATERIALIZED (SELECT doc_id, term, depth, border, n1, n2, n3, n4, n5, row_number() OVER (PARTITION BY doc_id ORDER BY {", ".join(_KEYS)}) AS pos FROM lv),
    e AS MATERIALIZED (SELECT min(term) AS term, doc_id, min(pos) AS start_pos, max(pos) AS end_pos, min(depth) AS depth FROM num WHERE border = 1 GROUP BY doc_id, n1, n2, n3, n4, n5),
    t AS MATERIALIZED (SELECT term, doc_id, pos, depth FROM num WHERE border = 0)
"""

_META_NODES = "".join(f" UNION ALL SELECT doc_id, [{n}], '{c}', 1 FROM docs" for n, c in ((-2, "source"), (-1, "lang")))
_META_WORDS = "".join(
    f" UNION ALL SELECT doc_id, [{n}, generate_subscripts(w, 1)], unnest(w), 2 FROM (SELECT doc_id, {words_of(f"coalesce({c}, '')")} AS w FROM docs)" for n, c in ((-2, "source"), (-1, "lang"))
)


def _prose(meta: bool) -> str:
    return f"""WITH {_PROSE}
    nodes(doc_id, path, term, depth) AS (SELECT doc_id, CAST([] AS BIGINT[]), 'document', 0 FROM docs UNION ALL SELECT doc_id, [li], 'para', 1 FROM ln
        UNION ALL SELECT doc_id, [li, si], {_SENT}, 2 FROM se{_META_NODES if meta else ""}),
    points(doc_id, path, term, depth) AS (SELECT doc_id, [li, si, wi], term, 3 FROM wo{_META_WORDS if meta else ""}),
    {_NUMBERED}"""


_SECTIONS = f"""WITH {_PROSE}
    lg AS (SELECT *, (li - 1) // 16 AS g16, ((li - 1) % 16) // 4 AS g4, count(*) OVER (PARTITION BY doc_id, (li - 1) // 16) AS n16, count(*) OVER (PARTITION BY doc_id, (li - 1) // 4) AS n4 FROM ln),
    ld AS (SELECT doc_id, li, [g16, g4, li] AS path, CAST(1 + (n16 > 1)::INT + (n4 > 1)::INT AS INT) AS depth FROM lg),
    nodes(doc_id, path, term, depth) AS (SELECT doc_id, CAST([] AS BIGINT[]), 'document', 0 FROM docs
        UNION ALL SELECT DISTINCT doc_id, [g16], 'section', 1 FROM lg WHERE n16 > 1
        UNION ALL SELECT DISTINCT doc_id, [g16, g4], 'section', CAST(1 + (n16 > 1)::INT AS INT) FROM lg WHERE n4 > 1
        UNION ALL SELECT doc_id, path, 'para', depth FROM ld
        UNION ALL SELECT se.doc_id, list_append(path, si), {_SENT}, depth + 1 FROM se JOIN ld USING (doc_id, li)),
    points(doc_id, path, term, depth) AS (SELECT wo.doc_id, list_append(list_append(path, si), wi), term, depth + 2 FROM wo JOIN ld USING (doc_id, li)),
    {_NUMBERED}"""

_CHAT = f"""WITH parts AS (SELECT conv_id AS doc_id, turn, k, CASE k WHEN 1 THEN 'role' ELSE 'line' END AS name, {words_of("coalesce(CASE k WHEN 1 THEN role ELSE text END, '')")} AS ws
        FROM conversations, (VALUES (1), (2)) v(k)),
    nodes(doc_id, path, term, depth) AS (SELECT DISTINCT conv_id, CAST([] AS BIGINT[]), 'conversation', 0 FROM conversations UNION ALL SELECT conv_id, [turn], 'turn', 1 FROM conversations
        UNION ALL SELECT doc_id, [turn, k], name, 2 FROM parts),
    points(doc_id, path, term, depth) AS (SELECT doc_id, [turn, k, generate_subscripts(ws, 1)], unnest(ws), 3 FROM parts),
    {_NUMBERED}"""

_CATALOG = f"""WITH parts AS (SELECT p_partkey AS doc_id, k, CASE k WHEN 1 THEN 'key' WHEN 2 THEN 'brand' ELSE 'name' END AS name,
        {words_of("CASE k WHEN 1 THEN 'p' || p_partkey WHEN 2 THEN p_brand ELSE p_name END")} AS ws FROM part, (VALUES (1), (2), (3)) v(k)),
    nodes(doc_id, path, term, depth) AS (SELECT p_partkey, CAST([] AS BIGINT[]), 'entry', 0 FROM part UNION ALL SELECT doc_id, [k], name, 1 FROM parts),
    points(doc_id, path, term, depth) AS (SELECT doc_id, [k, generate_subscripts(ws, 1)], unnest(ws), 2 FROM parts),
    {_NUMBERED}"""


def _trade(fanin: str) -> str:
    level = {"nation": 0, "customer": 1, "order": 2}[fanin]
    doc = {"nation": "c_nationkey", "customer": "c_custkey", "order": "o_orderkey"}[fanin]
    keys = ["c_custkey", "o_orderkey", "rn"][level:]

    def path(n: int, *more: str) -> str:
        return "CAST([" + ", ".join([*keys[:n], *more]) + "] AS BIGINT[])"

    upper = ""
    if level == 0:
        upper += f"SELECT CAST(n_nationkey AS BIGINT), {path(0)}, 'nation', 0 FROM nation UNION ALL "
    if level <= 1:
        upper += f"SELECT CAST({doc} AS BIGINT), {path(1 - level)}, 'customer', {1 - level} FROM customer UNION ALL "
    return f"""WITH ord AS (SELECT o_orderkey, c_custkey, c_nationkey, list_concat({words_of("o_orderstatus")}, {words_of("o_orderpriority")}) AS ow FROM orders JOIN customer ON o_custkey = c_custkey),
    li AS (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_discount, l_extendedprice, l_linestatus, l_partkey, l_quantity, l_returnflag, l_shipdate, l_suppkey, l_tax) AS rn FROM lineitem),
    it AS (SELECT ord.*, rn, l_partkey, list_concat(list_concat({words_of("l_returnflag")}, {words_of("l_linestatus")}), list_concat({words_of("coalesce(p_name, '')")}, {words_of("coalesce(p_brand, '')")})) AS iw
        FROM li JOIN ord ON l_orderkey = o_orderkey LEFT JOIN part ON l_partkey = p_partkey),
    nodes(doc_id, path, term, depth) AS ({upper}SELECT CAST({doc} AS BIGINT), {path(2 - level)}, 'order', {2 - level} FROM ord
        UNION ALL SELECT CAST({doc} AS BIGINT), {path(3 - level)}, 'item', {3 - level} FROM it
        UNION ALL SELECT CAST({doc} AS BIGINT), {path(3 - level, "1000")}, 'partref', {4 - level} FROM it),
    points(doc_id, path, term, depth) AS (
        SELECT CAST({doc} AS BIGINT), list_append({path(2 - level)}, generate_subscripts(ow, 1) - 100), unnest(ow), {3 - level} FROM ord
        UNION ALL SELECT CAST({doc} AS BIGINT), list_append({path(3 - level)}, generate_subscripts(iw, 1)), unnest(iw), {4 - level} FROM it
        UNION ALL SELECT CAST({doc} AS BIGINT), {path(3 - level, "1000", "1")}, 'p' || l_partkey, {5 - level} FROM it),
    {_NUMBERED}"""


_SESSIONS = f"""WITH gp AS (SELECT *, ts - lag(ts) OVER w > INTERVAL 30 MINUTE AS pause FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
    ss AS (SELECT *, sum(CASE WHEN pause THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sid FROM gp),
    sr AS (SELECT user_id, CAST(sid AS BIGINT) AS sid, row_number() OVER (PARTITION BY user_id, sid ORDER BY ts, event_id) AS rn, {words_of("event_type")} AS ws FROM ss),
    nodes(doc_id, path, term, depth) AS (SELECT DISTINCT user_id, CAST([] AS BIGINT[]), 'user', 0 FROM events UNION ALL SELECT DISTINCT user_id, [sid], 'session', 1 FROM sr),
    points(doc_id, path, term, depth) AS (SELECT user_id, [sid, rn, generate_subscripts(ws, 1)], unnest(ws), 2 FROM sr),
    {_NUMBERED}"""

_TAG = r"""(?:"[^"]*"|''[^'']*''|[^>"''])*"""
_TOKEN = rf"""(?si)<!--.*?(?:-->|\z)|<![^>]*>|<script{_TAG}>(?:.*?</script\s*>|.*)|<style{_TAG}>(?:.*?</style\s*>|.*)|</?[A-Za-z][A-Za-z0-9]*{_TAG}>|[^<]+|<"""
_KEY = r"""([A-Za-z_:][-\w:.]*)(?:\s*=\s*("[^"]*"|''[^'']*''|[^\s"''>/]+))?"""
_QUOTES = "'\"'''"


def plain(text: str) -> str:
    """Text with the entities that the given pages have as characters."""
    return f"""regexp_replace(replace(replace(replace({text}, '&copy;', '©'), '&middot;', '·'), '&quot;', '"'), '&amp;?', '&', 'g')"""


def _pages(attributes: bool) -> str:
    """A page is a list of tokens; a recursion over them carries the stack of open elements."""
    keys, values = (f"regexp_extract_all(regexp_replace(rest, '/+$', ''), '{_KEY}', {n})" for n in (1, 2))
    listed = f"list_transform({values}, lambda v: {words_of(plain(f'trim(v, {_QUOTES})'))})"
    return f"""WITH RECURSIVE raw AS (SELECT page_id, regexp_extract_all(coalesce(html, ''), '{_TOKEN}') AS tk FROM pages),
    tl AS (SELECT page_id, unnest(tk) AS s, generate_subscripts(tk, 1) AS k FROM raw UNION ALL SELECT page_id, NULL, len(tk) + 1 FROM raw),
    kd AS (SELECT page_id, k, s, CASE WHEN s IS NULL THEN 'end' WHEN starts_with(s, '<!') THEN 'skip' WHEN regexp_matches(s, '^</[A-Za-z]') THEN 'close' WHEN regexp_matches(s, '^<[A-Za-z]') THEN 'open' ELSE 'text' END AS kind,
        coalesce(lower(regexp_extract(s, '^</?([A-Za-z][A-Za-z0-9]*)', 1)), '') AS name, coalesce(regexp_extract(s, '^<[A-Za-z][A-Za-z0-9]*({_TAG})>', 1), '') AS rest FROM tl),
    tok AS (SELECT page_id, k, kind, name, CASE WHEN kind = 'text' THEN {words_of(plain("s"))} ELSE [] END AS ws,
        CASE WHEN kind = 'open' AND {attributes} THEN {keys} ELSE [] END AS ks, CASE WHEN kind = 'open' AND {attributes} THEN {listed} ELSE [] END AS vs,
        name IN ('area', 'base', 'br', 'col', 'embed', 'hr', 'img', 'input', 'link', 'meta', 'source', 'track', 'wbr', 'script', 'style') OR ends_with(rest, '/') AS alone FROM kd WHERE kind <> 'skip'),
    tk2 AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY page_id ORDER BY k) AS n,
        CAST(CASE kind WHEN 'text' THEN len(ws) WHEN 'open' THEN 1 + alone::INT + coalesce(list_sum(list_transform(vs, lambda v: len(v) + 2)), 0) ELSE 0 END AS BIGINT) AS width FROM tok),
    st(page_id, n, names, starts, place, pn, ps, closed, pat) AS (
        SELECT page_id, 0::BIGINT, []::VARCHAR[], []::BIGINT[], 0::BIGINT, []::VARCHAR[], []::BIGINT[], 0::BIGINT, 0::BIGINT FROM pages
        UNION ALL
        SELECT page_id, n, CASE WHEN kind = 'open' AND NOT alone THEN list_append(names[1:len(names) - c], name) ELSE names[1:len(names) - c] END,
            CASE WHEN kind = 'open' AND NOT alone THEN list_append(starts[1:len(starts) - c], place + c + 1) ELSE starts[1:len(starts) - c] END, place + c + width, names, starts, c, place
        FROM (SELECT st.page_id, k.n, st.names, st.starts, st.place, k.kind, k.name, k.alone, k.width,
                CAST(CASE WHEN k.kind = 'end' THEN len(st.names) WHEN k.kind = 'close' OR k.kind = 'open' AND k.name = 'p' THEN coalesce(list_position(list_reverse(st.names), k.name), 0) ELSE 0 END AS BIGINT) AS c
            FROM st JOIN tk2 k ON k.page_id = st.page_id AND k.n = st.n + 1)),
    done AS MATERIALIZED (SELECT st.page_id, st.place, st.pn, st.ps, st.closed, st.pat, k.kind, k.name, k.ws, k.ks, k.vs, k.alone FROM st JOIN tk2 k ON k.page_id = st.page_id AND k.n = st.n),
    tags AS (SELECT page_id, unnest(ks) AS key, unnest(vs) AS ws, generate_subscripts(ks, 1) AS i, vs, len(pn) - closed + 1 AS depth, pat + closed + 1 AS base FROM done WHERE len(ks) > 0),
    attr AS MATERIALIZED (SELECT page_id, '@' || lower(key) AS term, ws, depth, CAST(base + 1 + coalesce(list_sum(list_transform(vs[1:i - 1], lambda v: len(v) + 2)), 0) AS BIGINT) AS a FROM tags),
    ends AS (SELECT page_id, unnest(range(1, closed + 1)) AS j, pn, ps, pat FROM done WHERE closed > 0),
    e AS MATERIALIZED (SELECT pn[len(pn) - j + 1] AS term, page_id AS doc_id, ps[len(ps) - j + 1] AS start_pos, pat + j AS end_pos, len(pn) - j AS depth FROM ends
        UNION ALL SELECT name, page_id, pat + closed + 1, place, len(pn) - closed FROM done WHERE kind = 'open' AND alone
        UNION ALL SELECT term, page_id, a, a + len(ws) + 1, depth FROM attr),
    t AS MATERIALIZED (SELECT unnest(ws) AS term, page_id AS doc_id, pat + generate_subscripts(ws, 1) AS pos, len(pn) AS depth FROM done WHERE len(ws) > 0
        UNION ALL SELECT unnest(ws), page_id, a + generate_subscripts(ws, 1), depth + 1 FROM attr WHERE len(ws) > 0)
"""


CORPUS = {
    "pages": _pages(True),
    "pages_plain": _pages(False),
    "sessions": _SESSIONS,
    "prose": _prose(False), "prose_meta": _prose(True), "sections": _SECTIONS, "chat": _CHAT, "catalog": _CATALOG,
    "trade_order": _trade("order"), "trade_customer": _trade("customer"), "trade_nation": _trade("nation"),
}

ELEMENTS = "SELECT term, doc_id, CAST(start_pos AS BIGINT) AS start_pos, CAST(end_pos AS BIGINT) AS end_pos, CAST(depth AS INT) AS depth FROM e"
WORDS = "SELECT term, doc_id, CAST(pos AS BIGINT) AS pos, CAST(depth AS INT) AS depth FROM t"


def side(kind: str, term: str) -> str:
    """One list under common names."""
    source = "SELECT doc_id, term, start_pos AS a, end_pos AS b, depth FROM e" if kind == "e" else "SELECT doc_id, term, pos AS a, pos AS b, depth FROM t"
    return f"({source} WHERE term = '{term}')"


def sides(outer: str, inner: str, outer_kind: str = "e", inner_kind: str = "w") -> str:
    """Both lists of a join, each cut to its term in a step of its own."""
    return f", o AS MATERIALIZED {side(outer_kind, outer)}, i AS MATERIALIZED {side(inner_kind, inner)}"


TESTS = {
    "inside": "i.a > o.a AND i.a < o.b",
    "child": "i.a > o.a AND i.a < o.b AND i.depth = o.depth + 1",
    "exact": "i.a = o.a + 1 AND i.b = o.b - 1",
}


JOINED = """SELECT o.doc_id, o.term AS outer_term, CAST(o.a AS BIGINT) AS o_start, CAST(o.b AS BIGINT) AS o_end, CAST(o.depth AS INT) AS o_depth,
        i.term AS inner_term, CAST(i.a AS BIGINT) AS i_pos, CAST(i.b AS BIGINT) AS i_end, CAST(i.depth AS INT) AS i_depth
        FROM o JOIN i ON o.doc_id = i.doc_id"""


def pairs(corpus: str, outer: str, inner: str, test: str, outer_kind: str = "e", inner_kind: str = "w") -> str:
    """SQL of a join result in the engine's columns."""
    return f"""{CORPUS[corpus]}{sides(outer, inner, outer_kind, inner_kind)}
        {JOINED} WHERE {TESTS.get(test, test)}"""
