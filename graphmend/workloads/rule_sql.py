"""The workload rules as SQL: rows (x, y, sat) of every rule, as DuckDB reads the tables."""

from __future__ import annotations

LINE = "l_orderkey || '-' || l_linenumber || '-' || l_partkey || '-' || l_suppkey || '-' || CAST(floor(l_extendedprice * 100) AS BIGINT)"
DOC_WORDS = r"list_distinct(regexp_extract_all(lower(text), '[a-zà-ÿ]+'))"
NAME_WORDS = r"list_distinct(regexp_extract_all(lower({}), '[a-zà-ÿ0-9]+'))"


def _jaccard(a: str, b: str) -> str:
    shared = f"len(list_intersect({a}, {b}))"
    return f"(CAST({shared} AS DOUBLE) / (len({a}) + len({b}) - {shared}))"


def _self(table: str, key: str, on: list[str], sat: str, order: str = "<") -> str:
    joins = " AND ".join(f"l.{c} = r.{c}" for c in on)
    return f"SELECT l.{key} AS x, r.{key} AS y, coalesce({sat}, false) AS sat FROM {table} l JOIN {table} r ON {joins} AND l.{key} {order} r.{key}"


_CUSTOMER = "(SELECT c_custkey, c_nationkey, n_regionkey FROM customer JOIN nation ON c_nationkey = n_nationkey)"
_SUPPLIER = "(SELECT s_suppkey, s_nationkey, s_acctbal, n_regionkey FROM supplier JOIN nation ON s_nationkey = n_nationkey)"
_LINES = f"(SELECT DISTINCT {LINE} AS vid, l_orderkey, l_linenumber FROM lineitem)"
_LABELLED = "(SELECT d.doc_id, text, quality FROM documents d JOIN labels USING (doc_id))"
_PAGES = r'''(SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, regexp_extract(html, '<html lang="([^"]*)"', 1) AS page_lang, regexp_extract(url, '://([^/?#]*)', 1) AS host FROM pages)'''
_WORDS = f"(SELECT doc_id, lang, words FROM (SELECT doc_id, lang, {DOC_WORDS} AS words FROM documents) WHERE len(words) > 0)"
_SUPPLIED = "(SELECT p_partkey, p_brand, p_type, sup FROM part JOIN (SELECT DISTINCT l_partkey, l_suppkey AS sup FROM lineitem JOIN supplier ON l_suppkey = s_suppkey) ON l_partkey = p_partkey)"
_BOUGHT = "(SELECT DISTINCT c_custkey, c_mktsegment, c_nationkey, l_partkey FROM customer JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey)"
_PURCHASE = "SELECT l.event_id AS x, r.event_id AS y, coalesce(l.ts >= r.ts, false) AS sat FROM events l JOIN events r ON l.user_id = r.user_id AND l.event_type = 'purchase' AND r.event_type = 'signup'"
_CUSTOMER_BAL = "(SELECT c_custkey, c_nationkey, c_acctbal, n_regionkey FROM customer JOIN nation ON c_nationkey = n_nationkey)"
_NAME_L, _NAME_R = NAME_WORDS.format("l.p_name"), NAME_WORDS.format("r.p_name")
_CNAME_L, _CNAME_R = NAME_WORDS.format("l.c_name"), NAME_WORDS.format("r.c_name")
_COSINE = "list_cosine_similarity(CAST(l.embedding AS DOUBLE[]), CAST(r.embedding AS DOUBLE[]))"

PAIRS = {
    "R1": _self(_CUSTOMER, "c_custkey", ["c_nationkey"], "l.n_regionkey = r.n_regionkey"),
    "R2": f"SELECT {LINE} AS x, o_orderkey AS y, bool_or(l_shipdate >= o_orderdate) AS sat FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL",
    "R3": _self(_LINES, "vid", ["l_orderkey", "l_linenumber"], "false"),
    "R4": _self("part", "p_partkey", ["p_name", "p_brand", "p_type"], "false"),
    "R5": _self("part", "p_partkey", ["p_name", "p_brand"], "l.p_type = r.p_type"),
    "R6": _self("part", "p_partkey", ["p_brand", "p_type", "p_size"], "false") + f" AND {_jaccard(_NAME_L, _NAME_R)} >= 0.3",
    "R7": f"SELECT DISTINCT l.p_partkey AS x, r.p_partkey AS y, l.p_type = 'PROMO' AS sat FROM {_SUPPLIED} l JOIN {_SUPPLIED} r ON l.sup = r.sup AND l.p_brand = r.p_brand AND l.p_partkey <> r.p_partkey AND r.p_type = 'PROMO'",
    "R8": _self("documents", "doc_id", ["text"], "l.lang = r.lang"),
    "R8b": _self("documents", "doc_id", ["text"], "l.source = r.source"),
    "R9": _self(_WORDS, "doc_id", ["lang"], "false") + f" AND least(len(l.words), len(r.words)) >= 0.8 * greatest(len(l.words), len(r.words)) AND {_jaccard('l.words', 'r.words')} >= 0.8",
    "R10": _self(_LABELLED, "doc_id", ["text"], "l.quality = r.quality"),
    "R11": f"SELECT c_custkey AS x, s_suppkey AS y, l.n_regionkey = r.n_regionkey AS sat FROM {_CUSTOMER} l JOIN {_SUPPLIER} r ON c_nationkey = s_nationkey",
    "R12": f"SELECT {LINE} AS x, o_orderkey AS y, bool_or(l_linestatus = 'F') AS sat FROM lineitem JOIN orders ON l_orderkey = o_orderkey AND o_orderstatus = 'F' GROUP BY ALL",
    "R13": _PURCHASE,
    "R14": _self(_PAGES, "page_id", ["title"], "l.page_lang = r.page_lang"),
    "R14b": _self(_PAGES, "page_id", ["title", "host"], "false"),
    "R15": f"SELECT l.vec_id AS x, r.vec_id AS y, l.label = r.label AS sat FROM embeddings l JOIN embeddings r ON l.vec_id < r.vec_id AND {_COSINE} >= 0.4",
    "R16": "SELECT l.conv_id || '-' || l.turn AS x, r.conv_id || '-' || r.turn AS y, l.turn <= r.turn AS sat FROM conversations l JOIN conversations r ON l.conv_id = r.conv_id AND l.role = 'system' AND l.turn <> r.turn",
    "R17": f"SELECT DISTINCT l.c_custkey AS x, r.c_custkey AS y, l.c_nationkey = r.c_nationkey AS sat FROM {_BOUGHT} l JOIN {_BOUGHT} r ON l.l_partkey = r.l_partkey AND l.c_mktsegment = r.c_mktsegment AND l.c_custkey < r.c_custkey",
    "R18": "SELECT doc_id AS x, item_id AS y, d.lang = 'en' AS sat FROM documents d JOIN benchmark b ON contains(d.text, b.text)",
    "R19fd": _self("(SELECT * FROM part WHERE p_brand = 'Brand#1')", "p_partkey", ["p_name"], "l.p_type = r.p_type"),
    "R19denial": _self("orders", "o_orderkey", ["o_custkey", "o_orderdate"], "l.o_orderstatus = r.o_orderstatus"),
    "R19md": _self("customer", "c_custkey", ["c_mktsegment", "c_nationkey"], "false") + f" AND {_jaccard(_CNAME_L, _CNAME_R)} >= 0.3",
    "R20a": f"SELECT s_suppkey AS x, c_custkey AS y, l.n_regionkey = r.n_regionkey AS sat FROM {_SUPPLIER} l JOIN {_CUSTOMER_BAL} r ON s_acctbal < c_acctbal AND s_nationkey = c_nationkey",
    "R20b": f"SELECT s_suppkey AS x, c_custkey AS y, l.n_regionkey = r.n_regionkey AS sat FROM {_SUPPLIER} l JOIN {_CUSTOMER_BAL} r ON s_acctbal < c_acctbal",
}


def pairs(name: str) -> str:
    return f"SELECT x, y, sat FROM ({PAIRS[name]})"


def violations(name: str, kind: str) -> str:
    return f"SELECT '{name}' AS rule_id, '{kind}' AS kind, CAST(x AS VARCHAR) AS \"left\", CAST(y AS VARCHAR) AS \"right\" FROM ({PAIRS[name]}) WHERE NOT sat"


def counts(name: str) -> str:
    return f"SELECT '{name}' AS rule_id, count(*) AS candidates, count(*) FILTER (WHERE sat) AS satisfied, count(*) FILTER (WHERE NOT sat) AS violated FROM ({PAIRS[name]})"


#: Of each label with generated star rules: single values (vid first), then (vid, leaf) of the arm with many leaves.
_STARS = {
    "part": ("SELECT p_partkey AS vid, p_name AS name, p_brand AS brand, p_type AS type, p_size AS size FROM part", "sup", "SELECT DISTINCT l_partkey AS vid, l_suppkey AS leaf FROM lineitem JOIN supplier ON l_suppkey = s_suppkey"),
    "customer": (
        "SELECT c_custkey AS vid, n_regionkey AS region, c_mktsegment AS segment, c_nationkey AS nation FROM customer JOIN nation ON c_nationkey = n_nationkey",
        "item", "SELECT DISTINCT o_custkey AS vid, l_partkey AS leaf FROM orders JOIN lineitem ON l_orderkey = o_orderkey"),
    "orders": (
        "SELECT o_orderkey AS vid, c_nationkey AS nation, o_custkey AS cust, o_orderstatus AS status, o_orderpriority AS priority FROM orders JOIN customer ON o_custkey = c_custkey",
        "item", "SELECT DISTINCT l_orderkey AS vid, l_partkey AS leaf FROM lineitem"),
}


def star_counts(specs: list[tuple[str, tuple[str, ...], str, str | None, bool]], constants: dict[str, str]) -> str:
    """Counts of generated star rules S0, S1, ...; constants: the column of a label's constant."""
    parts, views = [], []
    for label, (single, _, leaves) in _STARS.items():
        views += [f"one_{label} AS ({single})", f"many_{label} AS ({leaves})"]
    for i, (label, keys, target, constant, both) in enumerate(specs):
        many = _STARS[label][1]
        on = [f"l.{k} = r.{k}" for k in keys if k != many]
        if constant:
            on += [f"{side}.{constants[label]} = '{constant}'" for side in ("lr" if both else "l")]
        on.append("l.vid <> r.vid" if constant and not both else "l.vid < r.vid")
        met = f"SELECT DISTINCT l.vid, r.vid AS other, coalesce(l.{target} = r.{target}, false) AS sat FROM one_{label} l JOIN many_{label} a ON a.vid = l.vid JOIN many_{label} b ON b.leaf = a.leaf JOIN one_{label} r ON r.vid = b.vid AND {' AND '.join(on)}"
        parts.append(f"SELECT 'S{i}' AS rule_id, count(*) AS candidates, count(*) FILTER (WHERE sat) AS satisfied FROM ({met})")
    return f"WITH {', '.join(views)} {' UNION ALL '.join(parts)}"
