"""Sources: tables, texts, HTML, XML and JSON become postings (token, kind, doc_id, segment, begin, end, level, parent_begin, node_key)."""

from treematch.sources.corpora import CORPORA, attributes, corpus, nodes_from_text
from treematch.sources.keyed import Level, Value, encode_levels
from treematch.sources.markup import nodes_from_html, nodes_from_json, nodes_from_xml
from treematch.sources.tables import load

__all__ = ["CORPORA", "Level", "Value", "attributes", "corpus", "encode_levels", "load", "nodes_from_html", "nodes_from_json", "nodes_from_text", "nodes_from_xml"]
