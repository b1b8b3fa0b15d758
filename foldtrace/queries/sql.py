"""The adapters as SQL, for oracles: each gives rank, seq, func and what else a trace has."""

EVENTS = """(SELECT user_id AS rank, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS seq, event_type AS func,
  json_extract_string(props, '$.k') AS k, value AS dur, epoch_us(ts) AS t FROM events)"""
LINEITEM = """(SELECT l_suppkey AS rank, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_quantity,
  l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) - 1 AS seq, l_returnflag || l_linestatus AS func, l_partkey % 100 AS peer, l_linenumber AS tag,
  CAST(l_quantity AS BIGINT) AS size, l_extendedprice AS dur, epoch_us(l_shipdate) AS t, l_discount, l_tax FROM lineitem)"""
ORDERS = """(SELECT o_custkey % 64 AS rank, row_number() OVER (PARTITION BY o_custkey % 64 ORDER BY o_orderdate, o_orderkey) - 1 AS seq,
  o_orderstatus AS func, o_orderpriority AS priority, o_totalprice AS dur, epoch_us(o_orderdate) AS t FROM orders)"""
CONV = "(SELECT conv_id AS rank, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) - 1 AS seq, role AS func FROM conversations)"
PAGES = """(SELECT page_id AS rank, i - 1 AS seq, lower(substr(tag, 2)) AS func FROM (
  SELECT page_id, unnest(tags) AS tag, generate_subscripts(tags, 1) AS i FROM (SELECT page_id, regexp_extract_all(html, '</?[a-zA-Z][a-zA-Z0-9]*') AS tags FROM pages)))"""
DOCS = """(SELECT doc_id AS rank, i - 1 AS seq, 'line' AS func, line, lang FROM (
  SELECT doc_id, lang, unnest(ls) AS line, generate_subscripts(ls, 1) AS i FROM (SELECT doc_id, lang, string_split(text, chr(10)) AS ls FROM documents)))"""
TRACES = {"events": EVENTS, "lineitem": LINEITEM, "orders": ORDERS, "conv": CONV, "pages": PAGES, "docs": DOCS}
#: What is left of a signature when its separator is shown as |.
SIG = {
    "events": "func || '|0|k=' || k",
    "lineitem": "func || '|0|peer=' || peer || '|tag=' || tag || '|size=' || size",
    "orders": "func || '|0|priority=' || priority",
    "conv": "func || '|0|'",
    "pages": "func || '|0|'",
    "docs": "func || '|0|text=' || line || '|lang=' || lang",
}
