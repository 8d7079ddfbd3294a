"""The seven knowledge bases that the given tables are read as."""

from __future__ import annotations

from pyspark.sql import SparkSession

from propbounds.operators.kb import KnowledgeBase
from propbounds.sources.catalog import Tables
from propbounds.sources.mapping import EQUALS, KBSource, Mapping, link, literal, triplify_all

_CENTS = "CAST(round({} * 100) AS BIGINT)"
_DAY = ("date_format({}, 'yyyy-MM-dd')", "strftime({}, '%Y-%m-%d')")

PART = Mapping(
    "part",
    "concat('part/', p_partkey)",
    "Part",
    (
        literal("name", "p_name"),
        literal("brand", "p_brand"),
        literal("category", "p_type"),
        literal("size", "p_size", "long"),
        literal("price", _CENTS.format("p_retailprice"), "long"),
    ),
)
SUPPLIED_BY = Mapping(
    "(SELECT DISTINCT l_partkey, l_suppkey FROM {lineitem})",
    "concat('part/', l_partkey)",
    None,
    (link("suppliedBy", "concat('supplier/', l_suppkey)"),),
)
SUPPLIES = Mapping(
    "(SELECT DISTINCT l_partkey, l_suppkey FROM {lineitem})",
    "concat('supplier/', l_suppkey)",
    None,
    (link("supplies", "concat('part/', l_partkey)"),),
)
SUPPLIER = Mapping(
    "supplier", "concat('supplier/', s_suppkey)", "Supplier", (link("inNation", "concat('nation/', s_nationkey)"),)
)
EQUAL_PARTS = Mapping(
    "(SELECT p.p_partkey, m.first_key FROM {part} p JOIN (SELECT p_name, p_brand, p_type, min(p_partkey) AS first_key FROM {part} "
    "GROUP BY p_name, p_brand, p_type HAVING count(*) > 1) m ON p.p_name IS NOT DISTINCT FROM m.p_name "
    "AND p.p_brand IS NOT DISTINCT FROM m.p_brand AND p.p_type IS NOT DISTINCT FROM m.p_type)",
    "concat('part/', p_partkey)",
    None,
    (link(EQUALS, "CASE WHEN p_partkey <> first_key THEN concat('part/', first_key) END"),),
)
ORDER = Mapping(
    "orders",
    "concat('order/', o_orderkey)",
    "Order",
    (
        literal("status", "o_orderstatus"),
        literal("priority", "o_orderpriority"),
        literal("date", _DAY[0].format("o_orderdate"), "date", _DAY[1].format("o_orderdate")),
        literal("price", _CENTS.format("o_totalprice"), "long"),
        link("customer", "concat('customer/', o_custkey)"),
    ),
)
ORDER_LINKS = Mapping(
    "(SELECT DISTINCT l_orderkey, l_partkey, l_suppkey, l_linenumber FROM {lineitem})",
    "concat('order/', l_orderkey)",
    None,
    (
        link("hasPart", "concat('part/', l_partkey)"),
        link("hasSupplier", "concat('supplier/', l_suppkey)"),
        literal("lineNumber", "l_linenumber", "long"),
    ),
)
_LINES = (
    "(SELECT l_orderkey, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, "
    "l_quantity, l_extendedprice, l_shipdate) AS line FROM {lineitem})"
)
ORDER_LINES = Mapping(
    _LINES,
    "concat('order/', l_orderkey)",
    None,
    (link("hasLine", "concat('_:l', l_orderkey, '.', line)", kind="bnode"),),
)
LINE = Mapping(
    _LINES,
    "concat('_:l', l_orderkey, '.', line)",
    "Line",
    (link("ofOrder", "concat('order/', l_orderkey)"),),
    s_kind="bnode",
)
CUSTOMER = Mapping(
    "customer",
    "concat('customer/', c_custkey)",
    "Customer",
    (
        literal("name", "c_name"),
        literal("segment", "c_mktsegment"),
        literal("balance", _CENTS.format("c_acctbal"), "long"),
        link("inNation", "concat('nation/', c_nationkey)"),
    ),
)
PLACED = Mapping(
    "orders", "concat('customer/', o_custkey)", None, (link("placed", "concat('order/', o_orderkey)"),)
)
NATION = Mapping(
    "nation",
    "concat('nation/', n_nationkey)",
    "Nation",
    (literal("name", "n_name"), link("inRegion", "concat('region/', n_regionkey)")),
)
NATION_CUSTOMER = Mapping(
    "customer",
    "concat('nation/', c_nationkey)",
    None,
    (link("hasCustomer", "concat('customer/', c_custkey)"), literal("segment", "c_mktsegment")),
)
NATION_SUPPLIER = Mapping(
    "supplier", "concat('nation/', s_nationkey)", None, (link("hasSupplier", "concat('supplier/', s_suppkey)"),)
)
REGION = Mapping("region", "concat('region/', r_regionkey)", "Region", (literal("name", "r_name"),))
REGION_NATION = Mapping(
    "nation", "concat('region/', n_regionkey)", None, (link("hasNation", "concat('nation/', n_nationkey)"),)
)

DOCUMENT = Mapping(
    "documents",
    "concat('document/', doc_id)",
    "Document",
    (
        literal("text", "sha2(text, 256)", "digest", "sha256(text)"),
        literal("language", "lang"),
        literal("source", "source"),
        literal("length", "n_chars", "long"),
    ),
)
LABEL = Mapping(
    "labels",
    "concat('document/', doc_id)",
    None,
    (literal("quality", "quality", "long"), literal("toxic", "toxic", "long")),
)
EQUAL_DOCUMENTS = Mapping(
    "(SELECT d.doc_id, m.first_id FROM (SELECT doc_id, sha2(text, 256) AS h FROM {documents}) d "
    "JOIN (SELECT sha2(text, 256) AS h, min(doc_id) AS first_id FROM {documents} GROUP BY 1 HAVING count(*) > 1) m "
    "ON d.h IS NOT DISTINCT FROM m.h)",
    "concat('document/', doc_id)",
    None,
    (link(EQUALS, "CASE WHEN doc_id <> first_id THEN concat('document/', first_id) END"),),
    duck_rows="(SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS first_id FROM documents)",
)
DOCUMENT_LINES = Mapping(
    "documents",
    "concat('document/', doc_id)",
    "Document",
    (
        literal("line", "split(text, '\\n')", "string", "string_split(text, chr(10))", many=True),
        literal("word", "filter(split(text, '[ \\n]+'), x -> x <> '')", "string",
                "list_filter(regexp_split_to_array(text, '[ \\n]+'), lambda x: x <> '')", many=True),
    ),
)
BENCHMARK_ITEM = Mapping("benchmark", "concat('benchmark/', item_id)", "BenchmarkItem", (literal("text", "text"),))

_HOST = (r"regexp_extract(url, '^[a-z]+://([^/]*)', 1)", r"regexp_extract(url, '^[a-z]+://([^/]*)', 1)")
PAGE = Mapping(
    "pages",
    "concat('page/', page_id)",
    "Page",
    (
        literal("title", r"regexp_extract(html, '<title>([^<]*)</title>', 1)"),
        link("onHost", f"concat('host/', {_HOST[0]})"),
        literal("heading", r"regexp_extract_all(html, '<h1>([^<]*)</h1>', 1)", many=True),
        link("paragraph", r"transform(sequence(1, size(regexp_extract_all(html, '<p>', 0))), i -> concat('_:p', page_id, '.', i))",
             r"list_transform(range(1, len(regexp_extract_all(html, '<p>')) + 1), lambda i: concat('_:p', page_id, '.', i))",
             kind="bnode", many=True),
        link("link", r"regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)", many=True),
    ),
)
HOST = Mapping("pages", f"concat('host/', {_HOST[0]})", "Host", (link("hasPage", "concat('page/', page_id)"),))

CONVERSATION = Mapping(
    "conversations",
    "concat('conversation/', conv_id)",
    "Conversation",
    (
        literal("turn", "turn", "long"),
        literal("role", "role"),
        literal("text", "sha2(text, 256)", "digest", "sha256(text)"),
        literal("systemTurn", "CASE WHEN role = 'system' THEN turn END", "long"),
        literal("userTurn", "CASE WHEN role = 'user' THEN turn END", "long"),
    ),
)
USER = Mapping(
    "events",
    "concat('user/', user_id)",
    "User",
    (
        literal("eventType", "event_type"),
        literal("key", "get_json_object(props, '$.k')", "string", "json_extract_string(props, '$.k')"),
        literal("activeDay", _DAY[0].format("ts"), "date", _DAY[1].format("ts")),
        link("purchase", "CASE WHEN event_type = 'purchase' THEN concat('event/', event_id) END"),
    ),
)
VECTOR = Mapping(
    "embeddings",
    "concat('vector/', vec_id)",
    "Vector",
    (
        link("inCluster", "concat('cluster/', label)"),
        literal("component", "sequence(1, size(embedding))", "long", "range(1, len(embedding) + 1)", many=True),
    ),
)
CLUSTER = Mapping("embeddings", "concat('cluster/', label)", "Cluster", (link("member", "concat('vector/', vec_id)"),))

SOURCES = {
    k.name: k
    for k in (
        KBSource("part", (PART, SUPPLIED_BY, EQUAL_PARTS)),
        KBSource("catalogue", (PART, SUPPLIED_BY, SUPPLIES, SUPPLIER, EQUAL_PARTS)),
        KBSource("order", (ORDER, ORDER_LINKS, ORDER_LINES)),
        KBSource("order_parts", (ORDER, ORDER_LINKS, EQUAL_PARTS)),
        KBSource(
            "commerce",
            (
                REGION, REGION_NATION, NATION, NATION_CUSTOMER, NATION_SUPPLIER, CUSTOMER, PLACED, SUPPLIER, SUPPLIES,
                PART, SUPPLIED_BY, ORDER, ORDER_LINKS, ORDER_LINES, LINE,
            ),
        ),
        KBSource("nation", (NATION, NATION_CUSTOMER, NATION_SUPPLIER)),
        KBSource("customer", (CUSTOMER, PLACED)),
        KBSource("trade", (NATION, NATION_CUSTOMER, NATION_SUPPLIER, CUSTOMER, PLACED, SUPPLIER, REGION, REGION_NATION, ORDER)),
        KBSource("corpus", (DOCUMENT, LABEL, EQUAL_DOCUMENTS)),
        KBSource("corpus_text", (DOCUMENT_LINES, BENCHMARK_ITEM)),
        KBSource("web", (PAGE, HOST)),
        KBSource("dialogue", (CONVERSATION,)),
        KBSource("activity", (USER,)),
        KBSource("vectors", (VECTOR, CLUSTER)),
        KBSource(
            "all",
            (PART, SUPPLIED_BY, EQUAL_PARTS, NATION, NATION_CUSTOMER, NATION_SUPPLIER, CUSTOMER, PLACED, ORDER, ORDER_LINKS,
             DOCUMENT, LABEL, EQUAL_DOCUMENTS, CONVERSATION, USER),
        ),
    )
}


def load_kb(spark: SparkSession, sf_dir: str, name: str) -> KnowledgeBase:
    mappings = SOURCES[name].mappings
    states = any(p.name == EQUALS for m in mappings for p in m.props)
    return KnowledgeBase(triplify_all(Tables(spark, sf_dir), mappings), may_state_equality=states)
