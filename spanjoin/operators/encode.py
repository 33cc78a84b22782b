"""Encoders: nested documents to element intervals and word points.

Every encoder returns an :class:`Index` of two posting tables.  A document's tree is written as a flat
array of events in document order; an event's place in that array is its position, and an element
knows how many events it spans, so one ``posexplode`` gives both tables without pairing opens with
closes and without a shuffle where the document is a row.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spanjoin.functions.text import lines, sentences, tokens
from spanjoin.plans.durable import written
from spanjoin.plans.prefix import sum_before

_CLOSE = -1
SECTION_LINES = (16, 4)
#: Keys in a range of the two-level running sums over customers.
_RANGE = 4096


@dataclass(frozen=True)
class Index:
    """Element postings ``term, doc_id, start_pos, end_pos, depth`` and word postings ``term, doc_id, pos, depth``."""

    elements: DataFrame
    words: DataFrame
    #: Both in one plan, a word without an end, where they come from one.
    flat: DataFrame | None = None

    def element(self, term: str) -> DataFrame:
        return self.elements.where(F.col("term") == term)

    def word(self, term: str) -> DataFrame:
        return self.words.where(F.col("term") == term)


def _event(term: Column, depth: Column, width: Column) -> Column:
    return F.struct(term.alias("term"), depth.cast("int").alias("depth"), width.cast("int").alias("width"))


def _word_events(words: Column, depth: Column) -> Column:
    return F.transform(words, lambda w: _event(w, depth, F.lit(0)))


def _let(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use(value)`` with ``value`` computed once."""
    return F.element_at(F.transform(F.array(value), use), 1)


def _element(term: Column, depth: Column, content: Column) -> Column:
    def wrap(inner: Column) -> Column:
        return F.concat(F.array(_event(term, depth, F.size(inner) + 2)), inner, F.array(_event(F.lit(""), depth, F.lit(_CLOSE))))

    return _let(content, wrap)


def _name(name: str) -> Column:
    return F.lit(name)


def _postings(docs: DataFrame) -> Index:
    """From ``doc_id, events`` and, where a document comes in parts, the ``offset`` of the part."""
    offset = F.col("offset") if "offset" in docs.columns else F.lit(0)
    flat = docs.select(F.col("doc_id").cast("long").alias("doc_id"), offset.cast("long").alias("offset"), F.posexplode("events").alias("at", "event")).where("event.width >= 0")
    start = F.col("offset") + F.col("at") + 1
    end = F.when(F.col("event.width") > 0, start + F.col("event.width") - 1)
    both = flat.select("event.term", "doc_id", start.alias("start_pos"), end.alias("end_pos"), "event.depth")
    return Index(both.where("end_pos IS NOT NULL"), both.where("end_pos IS NULL").select("term", "doc_id", F.col("start_pos").alias("pos"), "depth"), both)


def _roots(parts: DataFrame, term: str, width: str) -> DataFrame:
    """The root element of each document, from the widths of its parts."""
    whole = parts.groupBy("doc_id").agg((F.sum(width) + 2).cast("long").alias("end_pos"))
    return whole.select(F.lit(term).alias("term"), "doc_id", F.lit(1).cast("long").alias("start_pos"), "end_pos", F.lit(0).alias("depth"))


def _paragraph(line: Column, number: Column, depth: Column) -> Column:
    def sentence(text: Column, i: Column) -> Column:
        first = F.when(number == 0, F.lit("headline")).otherwise(F.lit("lead"))
        return _element(F.when(i == 0, first).otherwise(F.lit("sent")), depth + 1, _word_events(tokens(text), depth + 2))

    return _element(_name("para"), depth, F.flatten(F.transform(sentences(line), sentence)))


def _sections(body: Column) -> Column:
    """Paragraphs in groups of 16 lines and, inside, of 4; a group of one line is not wrapped."""
    many, few = SECTION_LINES

    def group(start: Column, size: int, depth: Column, inside: Callable[[Column, Column], Column]) -> Column:
        def wrapped(n: Column) -> Column:
            deep = inside(n, depth + 1)
            return F.when(n > 1, _element(_name("section"), depth, deep)).otherwise(inside(n, depth))

        return _let(F.least(F.lit(size), F.size(body) - start), wrapped)

    def starts(begin: Column, n: Column, step: int) -> Column:
        return F.sequence(begin, begin + n - 1, F.lit(step))

    def outer(start: Column) -> Column:
        return group(start, many, F.lit(1), lambda n, d: F.flatten(F.transform(starts(start, n, few), lambda s: inner(s, d))))

    def inner(start: Column, depth: Column) -> Column:
        return group(start, few, depth, lambda n, d: F.flatten(F.transform(starts(start, n, 1), lambda i: _paragraph(F.get(body, i), i, d))))

    return F.flatten(F.transform(starts(F.lit(0), F.size(body), many), outer))


def encode_prose(docs: DataFrame, meta: bool = False, sections: bool = False) -> Index:
    """``document > para > headline | lead | sent > word`` from ``doc_id, text`` (and ``source, lang`` with ``meta``).

    The first sentence of the first line is a headline, of other lines a lead.  With ``meta`` the
    document begins with a ``source`` and a ``lang`` element; with ``sections`` consecutive lines are
    grouped into self-nested sections.  Row-local: no shuffle.
    """
    body = lines(F.col("text"))
    if sections:
        content = _let(body, _sections)
    else:
        content = F.flatten(F.transform(body, lambda line, i: _paragraph(line, i, F.lit(1))))
    if meta:
        head = [_element(_name(c), F.lit(1), _word_events(tokens(F.col(c)), F.lit(2))) for c in ("source", "lang")]
        content = F.concat(*head, content)
    return _postings(docs.select("doc_id", _element(_name("document"), F.lit(0), content).alias("events")))


def encode_chat(conversations: DataFrame) -> Index:
    """``conversation > turn > role | line > word``; turns in order, ties by role and text.

    A turn's events are made where the row is and moved by the widths of the turns before it: running
    sums over ranges of turns, so no conversation is gathered, however long.
    """
    parts = [_element(_name(n), F.lit(2), _word_events(tokens(F.col(c)), F.lit(3))) for n, c in (("role", "role"), ("line", "text"))]
    width = (F.size(tokens(F.col("role"))) + F.size(tokens(F.col("text"))) + 6).cast("long")
    turns = conversations.select(F.col("conv_id").cast("long").alias("doc_id"), "turn", "role", "text", width.alias("width"))
    placed = sum_before(turns, "doc_id", ["turn", "role", "text"], "width", "before", F.floor(F.col("turn") / _RANGE))
    inside = _postings(placed.select("doc_id", (F.col("before") + 1).alias("offset"), _element(_name("turn"), F.lit(1), F.concat(*parts)).alias("events")))
    return Index(_roots(turns, "conversation", "width").unionByName(inside.elements), inside.words)


def encode_catalog(part: DataFrame) -> Index:
    """``entry > key | brand | name > word`` for every part; row-local."""
    key = F.concat(F.lit("p"), F.col("p_partkey").cast("string"))
    fields = [("key", key), ("brand", F.col("p_brand")), ("name", F.col("p_name"))]
    content = F.concat(*(_element(_name(n), F.lit(1), _word_events(tokens(c), F.lit(2))) for n, c in fields))
    return _postings(part.select(F.col("p_partkey").alias("doc_id"), _element(_name("entry"), F.lit(0), content).alias("events")))


@dataclass(frozen=True)
class TradeRows:
    """Customers, orders and items with their widths and places, whatever the document is.

    ``people`` has ``customer_start`` in the nation, ``bought`` also ``order_before`` in the customer, ``sold``
    also ``in_order``, the item's place after the order's start.
    """

    people: DataFrame
    bought: DataFrame
    sold: DataFrame


def trade_rows(customer: DataFrame, orders: DataFrame, lineitem: DataFrame, part: DataFrame, nations: bool = True, keep: Callable[[DataFrame, str], DataFrame] = lambda rows, _: rows) -> TradeRows:
    """What every ``encode_trade`` starts from; without ``nations`` customers are not numbered in their nation.

    ``keep`` gets orders and then items with a label, and may write them: the items are joined with the orders that it returns.
    """
    # A part's words are taken once for each part; a separator between two texts keeps their words apart.
    named = part.select("p_partkey", tokens(F.concat_ws(" ", "p_name", "p_brand")).alias("part_words"))
    listed = lineitem.join(named, F.col("l_partkey") == F.col("p_partkey"), "left")
    words = F.concat(tokens(F.concat_ws(" ", "l_returnflag", "l_linestatus")), F.coalesce("part_words", F.array().cast("array<string>")))
    # Words travel as one text, which is smaller than an array; no word holds a space.
    items = listed.withColumn("item_words", words).withColumn("item_width", (F.size("item_words") + 5).cast("long")).withColumn("item_text", F.concat_ws(" ", "item_words")).drop("item_words", "part_words")
    in_order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", *sorted(c for c in lineitem.columns if c not in ("l_orderkey", "l_linenumber")))
    items = items.withColumn("item_before", F.coalesce(F.sum("item_width").over(in_order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    split = F.when(F.col("item_text") == "", F.array().cast("array<string>")).otherwise(F.split("item_text", " ", -1))
    items = items.select("l_orderkey", "l_partkey", split.alias("item_words"), "item_width", "item_before")

    widths = items.groupBy("l_orderkey").agg(F.sum("item_width").alias("items_width"))
    own = F.flatten(F.array(tokens(F.col("o_orderstatus")), tokens(F.col("o_orderpriority"))))
    placed = orders.select("o_orderkey", "o_custkey", own.alias("order_words")).join(widths, F.col("o_orderkey") == F.col("l_orderkey"), "left").drop("l_orderkey")
    placed = placed.withColumn("order_width", F.coalesce("items_width", F.lit(0)) + F.size("order_words") + 2)
    in_customer = Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, -1)
    placed = placed.withColumn("order_before", F.coalesce(F.sum("order_width").over(in_customer), F.lit(0)))

    people = customer.select("c_custkey", F.col("c_nationkey").cast("long").alias("c_nationkey"))
    spans = placed.groupBy("o_custkey").agg(F.sum("order_width").alias("orders_width"))
    people = people.join(spans, F.col("c_custkey") == F.col("o_custkey"), "left").drop("o_custkey").withColumn("customer_width", F.coalesce("orders_width", F.lit(0)) + 2)
    if nations:
        # Customers without a nation are numbered by themselves: they have a place in other documents.
        people = people.withColumn("_nation", F.coalesce("c_nationkey", F.lit(-1 << 63)))
        people = sum_before(people, "_nation", "c_custkey", "customer_width", "customer_before", F.floor(F.col("c_custkey") / _RANGE)).drop("_nation")
        people = people.withColumn("customer_start", F.col("customer_before") + 2)
    else:
        people = people.withColumn("customer_start", F.lit(1).cast("long"))
    bought = placed.join(people.select("c_custkey", "c_nationkey", "customer_start"), F.col("o_custkey") == F.col("c_custkey"))
    bought = keep(bought, "bought")
    head = bought.select("o_orderkey", "c_custkey", "c_nationkey", "customer_start", "order_before", F.size("order_words").alias("n_words"))
    sold = items.join(head, F.col("l_orderkey") == F.col("o_orderkey")).withColumn("in_order", F.col("n_words") + F.col("item_before") + 1)
    sold = sold.select("l_partkey", "item_words", "item_width", "in_order", "o_orderkey", "c_custkey", "c_nationkey", "customer_start", "order_before")
    return TradeRows(people, bought, keep(sold, "sold"))


def encode_trade(
    customer: DataFrame, orders: DataFrame, lineitem: DataFrame, part: DataFrame, nation: DataFrame | None = None, fanin: str = "customer", rows: TradeRows | None = None
) -> Index:
    """``nation > customer > order > item > word`` from the business tables, one document by ``fanin``.

    Item words are return flag, line status, part name and brand, then a ``partref`` with the part's
    key; order words are status and priority.  Positions come from widths: an item's width is local,
    an order's the sum of its items', a customer's of its orders', and starts are running sums of
    widths, over ranges where a nation's customers are too many for a task.  So even a document of
    billions of words is numbered without being in one place.  ``rows`` are the same tables' rows if
    they were made before, with nations.
    """
    root = {"order": 2, "customer": 1, "nation": 0}[fanin]
    rows = rows or trade_rows(customer, orders, lineitem, part, fanin == "nation")
    if fanin == "nation":
        rows = TradeRows(*(x.where("c_nationkey IS NOT NULL") for x in (rows.people, rows.bought, rows.sold)))
    doc = {"order": "o_orderkey", "customer": "c_custkey", "nation": "c_nationkey"}[fanin]
    zero, one = F.lit(0).cast("long"), F.lit(1).cast("long")
    customer_start = F.col("customer_start") if fanin == "nation" else one
    order_start = one if fanin == "order" else customer_start + F.col("order_before") + 1
    people = rows.people.withColumn("customer_start", customer_start)
    bought = rows.bought.withColumn("order_start", order_start)
    sold = rows.sold.withColumn("item_start", order_start + F.col("in_order"))

    def span(rows: DataFrame, term: str, start: Column, width: Column, level: int) -> DataFrame:
        return rows.select(F.lit(term).alias("term"), F.col(doc).cast("long").alias("doc_id"), start.cast("long").alias("start_pos"), (start + width - 1).cast("long").alias("end_pos"), F.lit(level - root).alias("depth"))

    after = F.col("item_start") + F.size("item_words") + 1
    elements = span(bought, "order", F.col("order_start"), F.col("order_width"), 2)
    elements = elements.unionByName(span(sold, "item", F.col("item_start"), F.col("item_width"), 3))
    elements = elements.unionByName(span(sold, "partref", after, F.lit(3), 4))
    if fanin != "order":
        elements = elements.unionByName(span(people, "customer", F.col("customer_start"), F.col("customer_width"), 1))
    if fanin == "nation":
        whole = people.groupBy("c_nationkey").agg((F.sum("customer_width") + 2).alias("width"))
        if nation is not None:
            whole = nation.select(F.col("n_nationkey").cast("long").alias("c_nationkey")).join(whole, "c_nationkey", "left").select("c_nationkey", F.coalesce("width", zero + 2).alias("width"))
        elements = elements.unionByName(span(whole, "nation", zero + 1, F.col("width"), 0))

    def points(rows: DataFrame, start: Column, listed: Column, level: int) -> DataFrame:
        flat = rows.select(F.col(doc).cast("long").alias("doc_id"), start.alias("_start"), F.posexplode(listed).alias("_i", "term"))
        return flat.select("term", "doc_id", (F.col("_start") + F.col("_i") + 1).cast("long").alias("pos"), F.lit(level - root).alias("depth"))

    texts = points(bought, F.col("order_start"), F.col("order_words"), 3).unionByName(points(sold, F.col("item_start"), F.col("item_words"), 4))
    keys = F.array(F.concat(F.lit("p"), F.col("l_partkey").cast("string")))
    return Index(elements, texts.unionByName(points(sold, after, keys, 5)))


def encode_events(events: DataFrame, gap_minutes: int = 30) -> Index:
    """``user > session > event type`` with sessions cut where a user pauses for ``gap_minutes``.

    Pauses, session numbers and positions are running values over days of a user, so a user's events
    need not fit a task.
    """
    day = F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date"))
    words = tokens(F.col("event_type"))
    rows = events.select(F.col("user_id").cast("long").alias("doc_id"), "ts", "event_id", "event_type", F.size(words).cast("long").alias("n"), day.alias("day"))
    earlier = Window.partitionBy("doc_id").orderBy("day")
    last = rows.groupBy("doc_id", "day").agg(F.max("ts").alias("last")).select("doc_id", "day", F.lag("last").over(earlier).alias("_last"))
    prior = F.coalesce(F.lag("ts").over(Window.partitionBy("doc_id", "day").orderBy("ts", "event_id")), "_last")
    starts = (prior.isNull() | (F.col("ts") - prior > F.expr(f"INTERVAL {gap_minutes} MINUTES"))).cast("long")
    marked = rows.join(last, ["doc_id", "day"]).withColumn("starts", starts).drop("_last")
    marked = sum_before(marked, "doc_id", ["ts", "event_id"], "starts", "session", F.col("day")).withColumn("session", F.col("session") + F.col("starts"))
    marked = sum_before(marked, "doc_id", ["ts", "event_id"], "n", "before", F.col("day"))
    # The user's start, the borders of the sessions before, the session's start and the words before.
    at = 1 + 2 * F.col("session") - 1 + F.col("before")
    sessions = marked.groupBy("doc_id", "session").agg(F.min(at).alias("start_pos"), F.sum("n").alias("n"))
    spans = sessions.select(F.lit("session").alias("term"), "doc_id", "start_pos", (F.col("start_pos") + F.col("n") + 1).alias("end_pos"), F.lit(1).alias("depth"))
    users = _roots(sessions.withColumn("width", F.col("n") + 2), "user", "width")
    flat = marked.select("doc_id", at.alias("_at"), F.posexplode(words).alias("_i", "term"))
    return Index(users.unionByName(spans), flat.select("term", "doc_id", (F.col("_at") + F.col("_i") + 1).alias("pos"), F.lit(2).alias("depth")))


def number_large(events: DataFrame, chunk: int = 1 << 16) -> Index:
    """Postings of documents of any size from ``doc_id, seq, step, term``, a row for each open (1), close (-1) and word (0) in the order of ``seq``.

    Positions and depths are running sums over ranges of ``chunk`` rows.  An open and its close are the
    n-th of their document at their depth, so they meet in an equality join; nothing is held for a
    document or for its open elements.  ``seq`` may have gaps; a close needs no term.
    """
    rows = events.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("seq").cast("long").alias("seq"), F.col("step").cast("long").alias("step"), "term")
    rows = rows.withColumn("one", F.lit(1).cast("long"))
    piece = F.floor(F.col("seq") / chunk)
    placed = sum_before(sum_before(rows, "doc_id", "seq", "one", "before", piece), "doc_id", "seq", "step", "level", piece)
    placed = placed.select("doc_id", "step", "term", (F.col("before") + 1).alias("pos"), (F.col("level") - F.when(F.col("step") < 0, 1).otherwise(0)).cast("int").alias("depth"))
    words = placed.where("step = 0").select("term", "doc_id", "pos", "depth")
    borders = placed.where("step <> 0").withColumn("group", F.concat_ws("/", "doc_id", "depth", "step")).withColumn("one", F.lit(1).cast("long"))
    nth = sum_before(borders, "group", "pos", "one", "nth", F.floor(F.col("pos") / chunk)).drop("group", "one")
    opens = nth.where("step > 0").select("term", "doc_id", "depth", "nth", F.col("pos").alias("start_pos"))
    closes = nth.where("step < 0").select("doc_id", "depth", "nth", F.col("pos").alias("end_pos"))
    return Index(opens.join(closes, ["doc_id", "depth", "nth"]).select("term", "doc_id", "start_pos", "end_pos", "depth"), words)


def as_events(index: Index) -> DataFrame:
    """``doc_id, seq, step, term`` of an index, the input of ``number_large``."""
    opens = index.elements.select("doc_id", F.col("start_pos").alias("seq"), F.lit(1).alias("step"), "term")
    closes = index.elements.select("doc_id", F.col("end_pos").alias("seq"), F.lit(-1).alias("step"), F.lit(None).cast("string").alias("term"))
    return opens.unionByName(closes).unionByName(index.words.select("doc_id", F.col("pos").alias("seq"), F.lit(0).alias("step"), "term"))


def stored(index: Index) -> Index:
    """The index with its rows written once; both tables, and every query over them, scan what was written.

    Elements and words that come from one plan are computed once, in one table with a word's end left empty.
    """
    words = index.words.select("term", "doc_id", F.col("pos").alias("start_pos"), F.lit(None).cast("long").alias("end_pos"), "depth")
    both = index.flat if index.flat is not None else index.elements.select("term", "doc_id", "start_pos", "end_pos", "depth").unionByName(words)
    table = written(both, "index")
    return Index(table.where("end_pos IS NOT NULL"), table.where("end_pos IS NULL").select("term", "doc_id", F.col("start_pos").alias("pos"), "depth"), table)


def count_words_only(index: Index) -> Index:
    """The other numbering: words are counted and elements lie between counts.

    A word's position is its rank among the words of the document; an element starts at the number
    of words before it and ends one above its last.  Nesting and distance mean the same; exact fit
    does not, and elements may share positions.
    """
    rows = index.words.select("doc_id", F.col("pos").alias("at"), F.lit(1).alias("w"), F.lit(0).alias("kind"), "term", F.lit(None).cast("long").alias("start_pos"), "depth")
    opens = index.elements.select("doc_id", F.col("start_pos").alias("at"), F.lit(0).alias("w"), F.lit(1).alias("kind"), "term", "start_pos", "depth")
    closes = index.elements.select("doc_id", F.col("end_pos").alias("at"), F.lit(0).alias("w"), F.lit(2).alias("kind"), "term", "start_pos", "depth")
    so_far = F.sum("w").over(Window.partitionBy("doc_id").orderBy("at").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    counted = rows.unionByName(opens).unionByName(closes).withColumn("n", so_far.cast("long"))
    words = counted.where("kind = 0").select("term", "doc_id", F.col("n").alias("pos"), "depth")
    spans = counted.where("kind > 0").groupBy("doc_id", "term", "depth", "start_pos").agg(F.min("n").alias("a"), (F.max("n") + 1).alias("b"))
    return Index(spans.select("term", "doc_id", F.col("a").alias("start_pos"), F.col("b").alias("end_pos"), "depth"), words)
