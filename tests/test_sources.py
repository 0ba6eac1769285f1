from __future__ import annotations

import pytest

from treematch.operators.joins import laminar_check, with_paths
from treematch.plans import operator_queries
from treematch.sources import corpus, nodes_from_html, nodes_from_json, nodes_from_xml
from treematch.sources.markup import parse_html, parse_json, parse_xml

SF = "/root/testdata/sf0.001"


def elements(nodes):
    return {(t, b, e, level) for t, b, e, level, _ in nodes if t.startswith("elem:")}


def test_html_rule():
    nodes = parse_html("<!doctype html><html><body><p>One <b>two<p>three</p>four<br>five</i><!-- <p>no</p> --><script>var p = '<p>';</script></body>")
    assert elements(nodes) == {("elem:html", 1, 19, 1), ("elem:body", 2, 18, 2), ("elem:p", 3, 17, 3), ("elem:b", 5, 16, 4), ("elem:p", 7, 9, 5), ("elem:br", 11, 12, 5), ("elem:script", 14, 15, 5)}
    words = [t for t, *_ in nodes if t.startswith("word:")]
    assert words == ["word:one", "word:two", "word:three", "word:four", "word:five"]
    assert not any(t == "word:var" for t in words)
    for text in ("", "plain words", "<", "<p", "</p>", "<p></b></p>"):
        parse_html(text)


def test_xml_and_json():
    nodes = parse_xml('<a x="1"><b>two words</b><b/></a>')
    assert ("elem:a", 1, 9, 1, 0) in nodes
    assert ("pair:@x=1", 2, 2, 2, 1) in nodes
    assert any(t == "pair:b=two words" for t, *_ in nodes)
    found = {t for t, *_ in parse_json('{"k": 69, "l": [1, {"m": "x"}]}')}
    assert {"pair:k=69", "pair:l=1", "elem:l", "pair:m=x"} <= found


def test_one_tree_by_three_front_ends(spark):
    df = spark.createDataFrame([(1, "<a><b>x</b></a>", '{"a": 1}'), (2, None, None)], "id int, markup string, js string")
    html, xml = (f(df, "id", "markup").filter("kind = 'elem'").select("token", "begin", "end").collect() for f in (nodes_from_html, nodes_from_xml))
    assert sorted(html) == sorted(xml)
    assert nodes_from_json(df, "id", "js").filter("kind = 'pair'").count() == 1


@pytest.mark.parametrize("name", ["trade", "nation", "prose", "dialog", "page", "session", "chain", "chain_flat"])
def test_corpora_nest(spark, name):
    rows = corpus(spark, SF, name)
    keyed = rows.filter("kind <> 'pair'")
    assert keyed.count() > 0
    ends = keyed.toPandas()
    for _, doc in ends.groupby("doc_id"):
        stack = []
        for b, e in sorted(set(zip(doc.begin, doc.end, strict=True)), key=lambda x: (x[0], -x[1])):
            while stack and stack[-1] < b:
                stack.pop()
            assert b <= e
            assert not stack or e <= stack[-1]
            stack.append(e)


def test_paths_and_check(spark):
    rows = corpus(spark, SF, "page").filter("doc_id < 5")
    assert laminar_check(rows).count() == 0
    bad = spark.createDataFrame([("elem:a", "elem", 1, 0, 1, 5, 1, 0, "a"), ("elem:b", "elem", 1, 0, 3, 9, 2, 1, "b")], rows.schema)
    assert [r.doc_id for r in laminar_check(bad).collect()] == [1]
    some = with_paths(rows).filter("token = 'elem:li'").first()
    assert some.path[-1] == "li"
    assert len(some.dewey) == len(some.path) == some.level == len(some.ancestors) + 1
    assert some.ancestors[-1] == some.parent_begin


def test_long_tag_names_are_whole(spark, tmp_path):
    names = ["t" * 1200 + end for end in "ab"]
    html = "<html><body>" + "".join(f"<{n}>x</{n}>" for n in names) + "</body></html>"
    spark.createDataFrame([(1, "u", html)], "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    assert set(names) <= {r.tag for r in operator_queries.m04_encode_pages(spark, str(tmp_path)).collect()}
    counts = {r.tag: r.n for r in operator_queries.o19_tag_counts(spark, str(tmp_path)).collect()}
    assert [counts.get(n) for n in names] == [1, 1]
