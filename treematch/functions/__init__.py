"""Column functions on node positions: plain Catalyst expressions, no UDFs."""

from treematch.functions.positions import dewey_prefixes, dewey_text, gap, is_ancestor, is_dewey_ancestor, is_parent, path_matches, precedes, width, word_list

__all__ = ["dewey_prefixes", "dewey_text", "gap", "is_ancestor", "is_dewey_ancestor", "is_parent", "path_matches", "precedes", "width", "word_list"]
