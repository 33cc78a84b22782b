import pytest

from spanjoin.operators import search
from spanjoin.path.execute import path_query, regular_by_iteration
from spanjoin.path.parser import PathError, parse
from spanjoin.sources.pages import parse_page
from tests.trees import index, number, random_trees


@pytest.fixture(scope="module")
def chapter(spark):
    return index(spark, number(("chapter", [("section", [("section", [("title", ["x"])]), ("title", ["y"])]), ("figure", [("title", ["z"])]), ("title", ["t"])])))


def starts(df):
    return sorted(r["start_pos"] for r in df.collect())


def test_regular_paths(chapter):
    assert len(starts(path_query(chapter, "chapter/section*/title"))) == 3
    assert len(starts(path_query(chapter, "chapter/section+/title"))) == 2
    assert len(starts(path_query(chapter, "chapter/section?/title"))) == 2
    assert len(starts(path_query(chapter, "chapter/section//title"))) == 2
    assert len(starts(path_query(chapter, "chapter/section+"))) == 2


def test_regular_paths_on_random_trees(spark):
    x = index(spark, random_trees(seed=9, docs=40, names="abc"))
    for least, mark in ((0, "*"), (1, "+")):
        assert starts(path_query(x, f"//a/b{mark}/c")) == starts(regular_by_iteration(x, x.element("a"), "b", "c", least))
    two = path_query(x, "//a/b*/c*/a", output="pairs")
    brute = set()
    spans = x.elements.collect()
    for o in spans:
        for i in spans:
            if o["doc_id"] == i["doc_id"] and o["term"] == i["term"] == "a" and o["start_pos"] < i["start_pos"] and i["end_pos"] < o["end_pos"]:
                between = "".join(m["term"] for m in sorted((m for m in spans if m["doc_id"] == o["doc_id"] and o["start_pos"] < m["start_pos"] < i["start_pos"] and i["end_pos"] < m["end_pos"] < o["end_pos"]), key=lambda m: m["depth"]))
                if between == "b" * between.count("b") + "c" * between.count("c"):
                    brute.add((o["doc_id"], o["start_pos"], i["start_pos"]))
    assert {(r["doc_id"], r["f_start"], r["start_pos"]) for r in two.collect()} == brute


def test_predicates(spark):
    tree = ("doc", [("author", ["keller"]), ("author", ["keller", "brandt"]), ("p", ["ferry", "and", "harbour"])])
    other = number(("doc", [("author", ["keller", "brandt"]), ("p", ["ferry", "a", "b", "c", "d", "e", "harbour"])]), 2, number(tree))
    x = index(spark, other)
    docs = lambda q: sorted(r["doc_id"] for r in path_query(x, q).collect())
    assert docs("/doc[author/('keller' NOT 'brandt') AND near('ferry', 'harbour') <= 5]") == [1]
    assert docs("/doc[author='keller']") == [1]
    assert docs("/doc[author='keller brandt']") == [1, 2]
    assert docs("/doc[NOT author='keller']") == [2]
    assert docs("/doc['ferry' AND NOT 'and' OR author='keller']") == [1, 2]
    assert docs("/p") == [] and docs("//p['ferry and harbour']") == [1]
    assert path_query(x, "//author", output="count").first()[0] == 3
    assert path_query(x, "//author[nothing]", output="exists").first()[0] is False


def test_iteration_is_never_cut_short(chapter):
    with pytest.raises(RuntimeError):
        regular_by_iteration(chapter, chapter.element("chapter"), "section", "title", limit=1)


def test_errors_name_their_place():
    for text in ("/doc[", "/doc[author=]", "//", "/a//b*", "/a]"):
        with pytest.raises(PathError):
            parse(text)


def test_joined_search(spark):
    catalog = number(("entry", [("key", ["k1"]), ("author", ["jo", "keller"])]), 1)
    number(("entry", [("key", ["k2"]), ("author", ["keller"])]), 2, catalog)
    number(("entry", [("key", ["k3"]), ("author", ["doe"]), ("cite", ["k1"]), ("cite", ["kx"]), ("cite", ["k2", "k1"])]), 3, catalog)
    x = index(spark, catalog)
    found = search.joined_search(x, "entry", "cite", x, "entry", "key", ("author", "keller")).collect()
    assert [(r["doc_id"], r["content"]) for r in found] == [(3, "k1")]


def test_mixed_search(spark):
    x = index(spark, number(("d", [("au", ["anna", "e", "weaver"]), ("au", ["otto"]), ("au", ["miller"])])))
    people = spark.createDataFrame([("anna", "weaver"), ("otto", "miller"), ("no", "one")], "first string, last string")
    assert [tuple(r) for r in search.mixed_search(x, "au", people, ["first", "last"]).collect()] == [("anna", "weaver")]
    assert search.names_close(x, x.element("au"), "anna", "weaver", 2).count() == 1
    assert search.names_close(x, x.element("au"), "anna", "weaver", 1).count() == 0


def test_pages():
    rows = parse_page("<!doctype html><html lang='en'><body><p>one<p>two <b>three</p></i><br><script>var x = '</p>';</script><a href=u>A &amp; B</a>")
    names = [t for k, t, *_ in rows if k == "element"]
    assert names.count("p") == 2 and names.count("b") == 1 and "i" not in names and "script" in names
    assert [t for k, t, *_ in rows if k == "word"] == ["en", "one", "two", "three", "u", "a", "&", "b"]
    taken = [p for k, _, s, e, _ in rows for p in ({s, e} if k == "element" else {s})]
    assert sorted(taken) == list(range(1, len(taken) + 1))
    depth = {t: d for k, t, _, _, d in rows if k == "element"}
    assert depth["html"] == 0 and depth["@lang"] == 1 and depth["p"] == 2 and depth["b"] == 3
    assert parse_page("") == [] and parse_page("just words")[0][:2] == ("word", "just")
