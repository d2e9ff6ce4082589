"""Fixed schemas.

Positions count start and end tags of a document together, from 1; height is 0
at the root.  Offsets are characters of the source text, null where a forest
has none: s_off and o_off enclose the start tag, e_off ends the element.
"""

NODE = "doc_id bigint, name string, s bigint, e bigint, h int, parent_s bigint, s_off bigint, o_off bigint, e_off bigint, attrs map<string,string>"
POSTING = "name string, kind string, doc_id bigint, s bigint, e bigint, h int, parent_s bigint"
LINK = "doc_id bigint, owner_s bigint, s bigint, e bigint, name string, n_nodes bigint, s_off bigint, e_off bigint"
EVENT = "doc_id bigint, seq bigint, kind string, name string, text string"
COST = "query string, variant string, metric string, value double"
CONTEXT = ("doc_id", "s", "e", "h", "parent_s")
