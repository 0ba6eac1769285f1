from __future__ import annotations

from treematch import sqlapi
from treematch.operators import TreeIndex
from treematch.sources import corpus


def test_views_functions_and_table_function(spark):
    idx = TreeIndex(corpus(spark, "/root/testdata/sf0.001", "page").filter("doc_id < 10"))
    sqlapi.register(spark, idx, "page")
    found = sqlapi.twig(spark, "page", "//article//p", view="found")
    by_join = spark.sql(
        "SELECT a.doc_id, a.begin, p.begin FROM page_nodes a JOIN page_nodes p ON a.doc_id = p.doc_id AND is_ancestor(a.begin, a.end, p.begin, p.end) WHERE a.token = 'elem:article' AND p.token = 'elem:p'"
    )
    assert sorted(map(tuple, spark.sql("SELECT doc_id, article.begin, p.begin FROM found").collect())) == sorted(map(tuple, by_join.collect()))
    by_udtf = spark.sql(
        """SELECT d.doc_id, t.begins FROM (SELECT doc_id, collect_list(struct(begin, token, end, level, parent_begin)) AS n FROM page_nodes GROUP BY doc_id) d,
        LATERAL twig_document('//article//p', d.n.token, d.n.begin, d.n.end, d.n.level, d.n.parent_begin) t"""
    )
    assert by_udtf.count() == found.count()
