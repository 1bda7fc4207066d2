import random


import pytest

from sensegroup.config import RunConfig
from sensegroup.operators import corpus, html_context
from sensegroup.streaming import streams
from sensegroup.operators.html_context import climb, find_media, page_contexts, parse

IMG = '<img src="http://h/a.jpg" alt="x">'


def near(html, titles=None, window=100, **options):
    root, media = parse(html)
    (_, _, _, node) = find_media(root, media, "img")[0]
    return climb(node.parent, node, window, titles, skip=node, **options)


@pytest.mark.parametrize(
    "html, want",
    [
        (f"<div>far text<p>close text {IMG}</p></div>", ("close text", 1, "text")),
        (f"<section>grand parent<div>{IMG}</div></section>", ("grand parent", 2, "text")),
        (f"<ul><li>other item</li><li>own item {IMG}</li></ul>", ("own item", 1, "text")),
        (f"<div>around<ul><li>other item</li><li>{IMG}</li></ul></div>", ("", 1, "list")),
        (f"<script>var a = 1</script><style>p</style>{IMG}", ("", 1, "root")),
        (f"<p>tidy <b>bold {IMG}</b></p>", ("bold", 1, "text")),
    ],
)
def test_hand_made_trees(html, want):
    text, depth, _, stop = near(html)
    assert (text, depth, stop) == want


def test_title_rule_list_rule_and_window():
    html = f"<div>kiwi bird<p>no title {IMG}</p></div>"
    assert near(html, frozenset({"kiwi"}))[:2] == ("kiwi bird no title", 2)
    assert near(html, frozenset({"none"}))[3] == "root"
    inside = f"<div>around<ul><li>{IMG}</li></ul></div>"
    assert near(inside, list_rule=False)[0] == "around"
    words = " ".join(f"w{i}" for i in range(50))
    assert len(near(f"<p>{words} {IMG} tail words</p>", window=10)[0].split()) == 10
    assert "tail" in near(f"<p>{words} {IMG} tail words</p>", window=10)[0]


def test_broken_markup_gives_the_tidy_text():
    tidy = f"<article><h1>head</h1><p><b>one</b></p><p>two {IMG}</p></article>"
    broken = f'<article><h1>head</h1><p><b>one<script>var t="</p>";</script><p>two {IMG}</article>'
    assert near(tidy)[0] == near(broken)[0] == "two"
    assert near(f"{'<div>' * 3000}deep {IMG}")[0] == "deep"


def test_query_fragments():
    html = f"<p>the kiwi eats</p><ul><li>kiwi fruit</li><li>pear</li></ul><div>{IMG} side</div>"
    ((_, no, src, alt, fragments, _),) = page_contexts(html, [(7, "kiwi")], "sibling", None)
    assert [(f[0], f[1], f[3]) for f in fragments] == [("image", "side", False), ("query", "the kiwi eats", False), ("query", "kiwi fruit", True)]
    assert (no, src, alt) == (0, "http://h/a.jpg", "x")
    assert page_contexts(None, [(7, "kiwi")], "sibling", None) == []


def tokens(text):
    return (text or "").split()


def test_options_contain_each_other(spark):
    d = "/root/testdata/sf0.001"
    queries = corpus.labelled_queries(spark).filter("query_id < 3")
    results, pages = corpus.results(spark, d, queries), corpus.illustrated_pages(spark, d)
    found = {m: {(r.query_id, r.page_id): r for r in html_context.contexts(results, pages, m, window=10**6).collect()} for m in ("whole", "sibling", "sibling_image")}
    assert found["whole"] and found["whole"].keys() == found["sibling"].keys() == found["sibling_image"].keys()
    for k, r in found["sibling_image"].items():
        assert {f.text for f in r.fragments} <= {f.text for f in found["sibling"][k].fragments}
        assert set(tokens(r.plain_text)) <= set(tokens(found["whole"][k].plain_text))


def test_random_markup_never_fails():
    rng = random.Random(1)
    bits = ["<p>", "</p>", "<b>", "<li>", "<ul>", "</ul>", "text words", IMG, "</div>", "<div>", "<td>", "<tr>", "<table>", "<script>x</p></script>", "<!-- c -->", "&amp;", "<br>"]
    for _ in range(300):
        page_contexts("".join(rng.choice(bits) for _ in range(40)), [(0, "text")], "sibling", None)


def test_every_query_hit_gives_a_fragment():
    html = f"<div>{IMG} side</div>" + "".join(f"<p>kiwi number {'x' * i}</p>" for i in range(1, 13))
    ((*_, fragments, _),) = page_contexts(html, [(7, "kiwi")], "sibling", None)
    assert [f[1] for f in fragments if f[0] == "query"] == [f"kiwi number {'x' * i}" for i in range(1, 13)]
    ((*_, few, _),) = page_contexts(html, [(7, "kiwi")], "sibling", None, max_hits=5)
    assert len(few) == 6 and RunConfig().max_query_hits is None


def test_many_titles_are_looked_up_by_page_under_the_same_rule(spark, monkeypatch):
    pages = spark.createDataFrame([(1, f"<div>a kiwi<p>no name {IMG}</p><noscript>pear</noscript></div>"), (2, f"<p>caf&eacute; {IMG}</p>"), (3, f"<p>plain {IMG}</p>"), (4, None)], "page_id long, html string")
    results = spark.createDataFrame([(0, "name", i) for i in range(1, 5)], "query_id long, query string, page_id long")
    kb = spark.createDataFrame([("kiwi",), ("café",), ("pear",), ("other",)], "surface string")
    made = lambda: sorted(map(str, html_context.contexts(results, pages, "sibling", html_context.titles_of(kb)).collect()))
    few = made()
    monkeypatch.setattr(html_context, "MAX_TITLES", 3)
    assert made() == few and any("a kiwi no name" in r for r in few)
    found = {r.page_id: r.plain_text for r in html_context.contexts(results, pages, "sibling", html_context.titles_of(kb)).collect()}
    assert found == {1: "a kiwi no name", 2: "café", 3: ""}
    with pytest.raises(ValueError):
        streams.stream_vectors(pages, results, kb, kb, kb, html_context.titles_of(kb))
