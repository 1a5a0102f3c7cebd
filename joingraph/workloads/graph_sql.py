"""The graphs of `sources.build` in SQL: for each name the CTEs <name>_v and <name>_e."""

from __future__ import annotations

from joingraph.functions.ids import hashed_id_sql, mix_sql, vid_sql


def _basket(where: str) -> str:
    return f"SELECT {vid_sql('order', 'l_orderkey')} AS src, {vid_sql('part', 'l_partkey')} AS dst, sum(l_quantity) AS qty FROM lineitem {where} GROUP BY l_orderkey, l_partkey"


def _ends(name: str) -> str:
    return f"SELECT src AS id FROM {name}_e UNION SELECT dst FROM {name}_e"


_HREFS = "SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages"
_HOST = "regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)"
_LINES = "SELECT DISTINCT doc_id, CAST('0x' || substr(md5(line), 1, 14) AS BIGINT) AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 40"

#: name -> (edges, vertices)
GRAPH_SQL: dict[str, tuple[str, str]] = {
    "trade": (
        f"SELECT {vid_sql('customer', 'o_custkey')} AS src, {vid_sql('supplier', 'l_suppkey')} AS dst, count(*) AS n_lines, sum(l_extendedprice * (1 - l_discount)) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey, l_suppkey",
        f"SELECT {vid_sql('customer', 'c_custkey')} AS id, 'customer' AS kind, c_acctbal AS acctbal FROM customer UNION ALL SELECT {vid_sql('supplier', 's_suppkey')}, 'supplier', s_acctbal FROM supplier",
    ),
    "basket": (
        _basket(""),
        f"SELECT {vid_sql('order', 'o_orderkey')} AS id, 'order' AS kind, o_totalprice AS price FROM orders UNION ALL SELECT {vid_sql('part', 'p_partkey')}, 'part', p_retailprice FROM part",
    ),
    "basket47": (_basket("WHERE l_quantity >= 47"), _ends("basket47")),
    "basket45": (_basket("WHERE l_quantity >= 45"), _ends("basket45")),
    "follow": (
        f"SELECT DISTINCT {vid_sql('customer', 'a')} AS src, {vid_sql('customer', 'b')} AS dst FROM (SELECT o_custkey AS a, (l_partkey * l_partkey * l_partkey * (SELECT max(c_custkey) + 1 FROM customer)) // (SELECT (max(p_partkey) + 1) * (max(p_partkey) + 1) * (max(p_partkey) + 1) FROM part) AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey) WHERE a <> b",
        f"SELECT {vid_sql('customer', 'c_custkey')} AS id, c_acctbal AS acctbal, c_nationkey AS nation, c_mktsegment AS segment FROM customer",
    ),
    "web": (
        f"SELECT {vid_sql('page', 'page_id')} AS src, {hashed_id_sql('href')} AS dst, count(*) AS n FROM ({_HREFS}) GROUP BY page_id, href",
        f"SELECT {vid_sql('page', 'page_id')} AS id, url, {_HOST} AS host, regexp_extract({_HOST}, '([^.]+\\.[^.]+)$', 1) AS domain FROM pages UNION ALL SELECT DISTINCT {hashed_id_sql('href')}, href, NULL, NULL FROM ({_HREFS})",
    ),
    "geo": (
        f"SELECT {vid_sql('customer', 'c_custkey')} AS src, {vid_sql('nation', 'c_nationkey')} AS dst, 'customer_nation' AS edge_type FROM customer UNION ALL SELECT {vid_sql('supplier', 's_suppkey')}, {vid_sql('nation', 's_nationkey')}, 'supplier_nation' FROM supplier UNION ALL SELECT {vid_sql('nation', 'n_nationkey')}, {vid_sql('region', 'n_regionkey')}, 'nation_region' FROM nation",
        f"SELECT {vid_sql('customer', 'c_custkey')} AS id, 'customer' AS kind, c_name AS name FROM customer UNION ALL SELECT {vid_sql('supplier', 's_suppkey')}, 'supplier', s_name FROM supplier UNION ALL SELECT {vid_sql('nation', 'n_nationkey')}, 'nation', n_name FROM nation UNION ALL SELECT {vid_sql('region', 'r_regionkey')}, 'region', r_name FROM region",
    ),
    "session": (
        f"SELECT {vid_sql('event', 'event_id')} AS src, {vid_sql('event', 'next_id')} AS dst, gap FROM (SELECT event_id, lead(event_id) OVER w AS next_id, epoch_us(lead(ts) OVER w) - epoch_us(ts) AS gap FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE gap <= 21600000000",
        f"SELECT {vid_sql('event', 'event_id')} AS id, user_id, ts, event_type FROM events",
    ),
    "transition": (
        f"SELECT {vid_sql('customer', 'user_id')} AS src, {vid_sql('customer', 'next_user')} AS dst, ts FROM (SELECT user_id, ts, lead(user_id) OVER (ORDER BY ts, event_id) AS next_user FROM events) WHERE next_user IS NOT NULL",
        f"SELECT DISTINCT {vid_sql('customer', 'user_id')} AS id FROM events",
    ),
    "dialog": (
        f"SELECT a.id AS src, b.id AS dst FROM (SELECT {vid_sql('conversation', 'conv_id * 1000 + turn')} AS id FROM conversations) a JOIN (SELECT {vid_sql('conversation', 'conv_id * 1000 + turn')} AS id FROM conversations) b ON b.id = a.id + 1",
        f"SELECT {vid_sql('conversation', 'conv_id * 1000 + turn')} AS id, conv_id, turn, role, length(text) AS n_chars FROM conversations",
    ),
    "copies": (
        f"SELECT {vid_sql('document', 'first_id')} AS src, {vid_sql('document', 'doc_id')} AS dst, line FROM (SELECT doc_id, line, min(doc_id) OVER (PARTITION BY line) AS first_id FROM ({_LINES})) WHERE doc_id > first_id",
        f"SELECT {vid_sql('document', 'd.doc_id')} AS id, lang, source, quality, toxic FROM documents d LEFT JOIN (SELECT doc_id, max(quality) AS quality, max(toxic) AS toxic FROM labels GROUP BY doc_id) m ON m.doc_id = d.doc_id WHERE {vid_sql('document', 'd.doc_id')} IN ({_ends('copies')})",
    ),
}


def graph_ctes(*names: str) -> str:
    """CTEs of these graphs, edges first, without WITH."""
    return ", ".join(f"{n}_e AS MATERIALIZED ({GRAPH_SQL[n][0]}), {n}_v AS MATERIALIZED ({GRAPH_SQL[n][1]})" for n in names)


def pid_sql(rule: str, parts: int, shape: tuple[int, int] = (1, 1), s: str = "src", t: str = "dst") -> str:
    pair = lambda a, b: mix_sql(f"{mix_sql(a)} * 1000003 + {mix_sql(b)}")
    return {
        "random": f"{pair(s, t)} % {parts}",
        "undirected": f"{pair(f'least({s}, {t})', f'greatest({s}, {t})')} % {parts}",
        "source": f"{mix_sql(s)} % {parts}",
        "target": f"{mix_sql(t)} % {parts}",
        "grid": f"({mix_sql(s)} % {shape[0]}) * {shape[1]} + {mix_sql(t)} % {shape[1]}",
    }[rule]


def pagerank_sql(name: str, steps: int, weight: str = "1.0 / outdeg", reset: str = "0.15", extra: str = "") -> str:
    """PageRank as a chain of CTEs, one for each step; ranks rounded to six digits."""
    ctes = [graph_ctes(name), f"w AS MATERIALIZED (SELECT src, dst, {weight} AS w FROM (SELECT *, count(*) OVER (PARTITION BY src) AS outdeg FROM {name}_e))", f"base AS MATERIALIZED (SELECT id, CAST({reset} AS DOUBLE) AS reset FROM {name}_v)", *([extra] if extra else []), "r0 AS (SELECT id, CAST(1.0 AS DOUBLE) AS rank FROM base)"]
    for k in range(steps):
        ctes.append(f"r{k + 1} AS MATERIALIZED (SELECT b.id, b.reset + 0.85 * coalesce(s, 0) AS rank FROM base b LEFT JOIN (SELECT dst, sum(rank * w) AS s FROM w JOIN r{k} ON r{k}.id = w.src GROUP BY dst) m ON m.dst = b.id)")
    return f"WITH {', '.join(ctes)} SELECT id, round(rank, 6) AS rank FROM r{steps}"


def components_ctes(name: str, edges: str | None = None, forward: bool = False) -> str:
    """CTEs hist_<name> (step, id, label), labels after each step that changed one, and
    lab_<name> (id, label), the final ones; to follow WITH RECURSIVE."""
    e = edges or f"{name}_e"
    both = f"SELECT src AS a, dst AS b FROM {e}" + ("" if forward else f" UNION SELECT dst, src FROM {e}")
    return f"""both_{name} AS MATERIALIZED ({both}),
hist_{name} AS (
  SELECT 0 AS step, id, id AS label FROM {name}_v
  UNION ALL
  SELECT step, id, label FROM (
    SELECT step + 1 AS step, id, min(label) AS label, max(CASE WHEN min(label) < max(own) THEN 1 ELSE 0 END) OVER () AS moved FROM (
      SELECT step, id, label, label AS own FROM hist_{name}
      UNION ALL
      SELECT h.step, x.b AS id, h.label, NULL AS own FROM hist_{name} h JOIN both_{name} x ON x.a = h.id)
    GROUP BY step, id)
  WHERE moved = 1),
lab_{name} AS (SELECT id, min(label) AS label FROM hist_{name} GROUP BY id)"""
