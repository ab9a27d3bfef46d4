"""DuckDB twins of the graph builders: pairs of queries (vertices, edges)."""

from __future__ import annotations


def copurchase(th: float = 0.0) -> tuple[str, str]:
    return (
        "SELECT p_partkey AS vid, p_brand, p_type, p_size, p_retailprice FROM part",
        f"""SELECT DISTINCT p AS src, q AS dst FROM (SELECT l_partkey AS p, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS q
            FROM lineitem WHERE l_returnflag = 'R' AND l_discount >= {th}) WHERE p <> q""",
    )


def handoff_edges(gap: float, where: str = "TRUE") -> str:
    return f"""SELECT DISTINCT u AS src, w AS dst FROM (SELECT user_id AS u, lead(user_id) OVER o AS w, epoch_us(lead(ts) OVER o) - epoch_us(ts) AS apart
        FROM events WHERE {where} WINDOW o AS (ORDER BY ts, event_id)) WHERE u <> w AND apart <= {int(gap * 1_000_000)}"""


def handoff(gap: float = 20) -> tuple[str, str]:
    kinds = ", ".join(f"count(*) FILTER (event_type = '{t}') AS n_{t}" for t in ("click", "error", "purchase", "signup", "view"))
    return (
        f"""SELECT *, sum_cents - 5500 * n AS above_55, sum_cents - 5800 * n AS above_58 FROM
            (SELECT user_id AS vid, {kinds}, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS sum_cents FROM events GROUP BY user_id)""",
        handoff_edges(gap),
    )


def coshop() -> tuple[str, str]:
    return (
        """SELECT c_custkey AS vid, c_mktsegment, c_acctbal, n_name, r_name, r_regionkey FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey""",
        """SELECT DISTINCT a.c AS src, b.c AS dst FROM
            (SELECT DISTINCT l_partkey AS p, date_trunc('month', o_orderdate) AS m, l_returnflag AS f, o_custkey AS c FROM lineitem JOIN orders ON l_orderkey = o_orderkey) a JOIN
            (SELECT DISTINCT l_partkey AS p, date_trunc('month', o_orderdate) AS m, l_returnflag AS f, o_custkey AS c FROM lineitem JOIN orders ON l_orderkey = o_orderkey) b
            ON a.p = b.p AND a.m = b.m AND a.f = b.f WHERE a.c <> b.c""",
    )


def trade() -> tuple[str, str]:
    return (
        """SELECT CAST(r_regionkey AS BIGINT) * 8 AS vid, 'region' AS kind, NULL::VARCHAR AS segment, NULL::VARCHAR AS p_type, NULL::DOUBLE AS balance FROM region
           UNION ALL SELECT CAST(n_nationkey AS BIGINT) * 8 + 1, 'nation', NULL, NULL, NULL FROM nation
           UNION ALL SELECT s_suppkey * 8 + 2, 'supplier', NULL, NULL, s_acctbal FROM supplier
           UNION ALL SELECT p_partkey * 8 + 3, 'part', NULL, p_type, NULL FROM part
           UNION ALL SELECT c_custkey * 8 + 4, 'customer', c_mktsegment, NULL, c_acctbal FROM customer""",
        """SELECT DISTINCT o_custkey * 8 + 4 AS src, l_partkey * 8 + 3 AS dst, 'bought' AS color FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_returnflag = 'R' AND o_orderpriority = '1-URGENT'
           UNION ALL SELECT DISTINCT l_partkey * 8 + 3, l_suppkey * 8 + 2, 'supplied_by' FROM lineitem WHERE l_returnflag = 'R' AND l_linestatus = 'F' AND l_discount >= 0.08
           UNION ALL SELECT DISTINCT s_suppkey * 8 + 2, CAST(s_nationkey AS BIGINT) * 8 + 1, 'located_in' FROM supplier
           UNION ALL SELECT DISTINCT CAST(n_nationkey AS BIGINT) * 8 + 1, CAST(n_regionkey AS BIGINT) * 8, 'part_of' FROM nation
           UNION ALL SELECT DISTINCT CAST(c_nationkey AS BIGINT) * 8 + 1, c_custkey * 8 + 4, 'home_of' FROM customer WHERE c_acctbal >= 9000""",
    )


def docshare() -> tuple[str, str]:
    return (
        "SELECT d.doc_id AS vid, lang, source, n_chars, quality, toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id",
        """SELECT DISTINCT a.doc_id AS src, b.doc_id AS dst FROM (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, trim(unnest(string_split(text, chr(10))), ' ') AS line FROM documents) WHERE length(line) > 20) a
           JOIN (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, trim(unnest(string_split(text, chr(10))), ' ') AS line FROM documents) WHERE length(line) > 20) b ON a.line = b.line
           WHERE a.doc_id <> b.doc_id AND a.line IN (SELECT line FROM (SELECT DISTINCT doc_id, trim(unnest(string_split(text, chr(10))), ' ') AS line FROM documents) GROUP BY line HAVING count(*) BETWEEN 2 AND 10)""",
    )


def doctrail() -> tuple[str, str]:
    return (
        "SELECT doc_id AS vid, lang, source, n_chars FROM documents",
        """SELECT DISTINCT src, dst FROM (SELECT doc_id AS src, lead(doc_id) OVER (PARTITION BY source ORDER BY doc_id) AS dst FROM documents
           UNION ALL SELECT doc_id, lead(doc_id) OVER (PARTITION BY lang, n_chars // 500 ORDER BY doc_id) FROM documents) WHERE src <> dst""",
    )


def weblinks() -> tuple[str, str]:
    base = """(SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, regexp_extract(html, '<html lang="([a-z]+)"', 1) AS lang FROM pages)"""
    links = """(SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS target FROM pages)"""
    hosts = f"(SELECT host, row_number() OVER (ORDER BY host) - 1 AS id FROM (SELECT DISTINCT host FROM {base}))"
    targets = f"(SELECT target, row_number() OVER (ORDER BY target) - 1 AS id FROM (SELECT DISTINCT target FROM {links}))"
    return (
        f"""SELECT page_id * 4 AS vid, 'page' AS kind, lang, NULL::INTEGER AS path_length FROM {base}
            UNION ALL SELECT id * 4 + 1, 'host', NULL, NULL FROM {hosts} UNION ALL SELECT id * 4 + 2, 'target', NULL, CAST(length(target) AS INTEGER) FROM {targets}""",
        f"""SELECT DISTINCT src, dst FROM (SELECT page_id * 4 AS src, id * 4 + 1 AS dst FROM {base} JOIN {hosts} USING (host)
            UNION ALL SELECT id * 4 + 1, page_id * 4 FROM {base} JOIN {hosts} USING (host) UNION ALL SELECT page_id * 4, id * 4 + 2 FROM {links} JOIN {targets} USING (target))""",
    )


def knn(m: int = 3) -> tuple[str, str]:
    return (
        "SELECT vec_id AS vid, label FROM embeddings",
        f"""SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY
            list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) DESC, b.vec_id) AS k FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE k <= {m}""",
    )


def dialog() -> tuple[str, str]:
    return (
        "SELECT conv_id * 100 + turn AS vid, turn, role, CAST(length(text) AS BIGINT) AS len FROM conversations",
        """SELECT DISTINCT src, dst FROM (SELECT conv_id * 100 + turn AS src, lead(conv_id * 100 + turn) OVER (ORDER BY conv_id, turn) AS dst FROM conversations) WHERE src <> dst""",
    )


def geo(most: int = 2) -> tuple[str, str]:
    return (
        "SELECT CAST(n_nationkey AS BIGINT) AS vid, n_name, n_regionkey AS region FROM nation",
        f"""SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY q DESC, dst) AS k FROM
            (SELECT c_nationkey AS src, s_nationkey AS dst, sum(CAST(l_quantity AS BIGINT)) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
             JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey GROUP BY ALL)) WHERE k <= {most}""",
    )


def synth(n: int, e: int, labels: int) -> tuple[str, str]:
    return (
        f"SELECT range AS vid, (range * 7919) % {labels} AS label FROM range({n})",
        f"""SELECT DISTINCT src, dst FROM (SELECT (x // 256) % {n} AS src, (y // 256) % {n} AS dst FROM (SELECT x, (x * 69069 + 1) % 4294967296 AS y FROM
            (SELECT (range * 1103515245 + 12345) % 4294967296 AS x FROM range({e})))) WHERE src <> dst""",
    )


def drawn(labels: int) -> tuple[str, str]:
    n = "(SELECT count(DISTINCT p_partkey) FROM part)"
    return (
        f"SELECT row_number() OVER (ORDER BY p_partkey) - 1 AS vid, ((p_partkey % 4294967296) * 7919) % {labels} AS label FROM (SELECT DISTINCT p_partkey FROM part)",
        f"""SELECT DISTINCT src, dst FROM (SELECT (x // 256) % {n} AS src, (y // 256) % {n} AS dst FROM (SELECT x, (x * 69069 + 1) % 4294967296 AS y FROM
            (SELECT ((o_orderkey % 4294967296) * 1103515245 + 12345) % 4294967296 AS x FROM orders))) WHERE src <> dst""",
    )
