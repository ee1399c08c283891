"""SQL texts that several queries share, in DuckDB's dialect."""

from __future__ import annotations

from fairseed.functions.coin import FULL, base, coin_sql
from fairseed.operators.lenses import SPANS
from fairseed.operators.rr import EDGE, ROOT


def weighted(pairs: str) -> str:
    return f"SELECT src, dst, 1::BIGINT AS p_num, count(*) OVER (PARTITION BY dst) AS p_den, (row_number() OVER (PARTITION BY dst ORDER BY src) - 1)::INTEGER AS pos FROM ({pairs})"


PARTS = "SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey WHERE a.l_partkey <> b.l_partkey"
_BUYS = "SELECT DISTINCT l_partkey, strftime(o_orderdate, '%Y%m') AS m, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
CUSTOMERS = f"SELECT DISTINCT a.o_custkey AS src, b.o_custkey AS dst FROM ({_BUYS}) a JOIN ({_BUYS}) b ON a.l_partkey = b.l_partkey AND a.m = b.m WHERE a.o_custkey <> b.o_custkey"
_TRADE = "SELECT DISTINCT l_suppkey + (SELECT max(c_custkey) + 1 FROM customer) AS s, o_custkey AS c FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
TRADE = f"SELECT s AS src, c AS dst FROM ({_TRADE}) UNION SELECT c, s FROM ({_TRADE})"
_EVENTS = "SELECT ts, user_id, event_type, json_extract(props, '$.k')::INTEGER AS k FROM events"
USERS = f"SELECT DISTINCT a.user_id AS src, b.user_id AS dst FROM ({_EVENTS}) a JOIN ({_EVENTS}) b ON a.event_type = b.event_type AND a.k = b.k WHERE a.ts < b.ts AND b.ts <= a.ts + INTERVAL 6 HOUR AND a.user_id <> b.user_id"


def capped(links: str, key: str, node: str, cap: str) -> str:
    """All pairs by keys that up to ``cap`` nodes share; by other keys both directions between each node and the smallest."""
    return (
        f"WITH l AS ({links}), s AS (SELECT {key}, count(*) AS c, min({node}) AS hub FROM l GROUP BY {key} HAVING count(*) > 1), m AS (SELECT l.*, c, hub FROM l JOIN s USING ({key})) "
        f"SELECT DISTINCT a.{node} AS src, b.{node} AS dst FROM m a JOIN m b ON a.{key} = b.{key} WHERE a.{node} <> b.{node} AND a.c <= {cap} "
        f"UNION SELECT hub, {node} FROM m WHERE c > {cap} AND hub <> {node} UNION SELECT {node}, hub FROM m WHERE c > {cap} AND hub <> {node}"
    )


_LINES = "SELECT DISTINCT doc_id, trim(line, ' ') AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line, ' ')) >= 20"
DOCS = capped(_LINES, "line", "doc_id", "50")
_HREFS = "SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages"
PAGES = capped(_HREFS, "href", "page_id", "(SELECT CASE WHEN count(*) > 1000 THEN 60 ELSE 30 END FROM pages)")
CHAT = "SELECT conv_id * 100 + turn AS src, conv_id * 100 + lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM conversations QUALIFY dst IS NOT NULL"
TREE = "SELECT n_regionkey::BIGINT AS src, (n_nationkey + 100)::BIGINT AS dst FROM nation UNION ALL SELECT (c_nationkey + 100)::BIGINT, c_custkey + 1000 FROM customer UNION ALL SELECT (s_nationkey + 100)::BIGINT, s_suppkey + (SELECT max(c_custkey) + 1001 FROM customer) FROM supplier"

SEED = 42
#: Lenses of the customer graph: nation, region, market segment.
GROUPS = {
    "customers": """SELECT 0 AS lens_id, (dense_rank() OVER (ORDER BY c_nationkey) - 1)::BIGINT AS comm_id, c_custkey AS node_id FROM customer
 UNION ALL SELECT 1, (dense_rank() OVER (ORDER BY n_regionkey) - 1)::BIGINT, c_custkey FROM customer JOIN nation ON c_nationkey = n_nationkey
 UNION ALL SELECT 2, (dense_rank() OVER (ORDER BY c_mktsegment) - 1)::BIGINT, c_custkey FROM customer""",
    "parts": """SELECT 0 AS lens_id, (dense_rank() OVER (ORDER BY p_brand) - 1)::BIGINT AS comm_id, p_partkey AS node_id FROM part
 UNION ALL SELECT 1, (dense_rank() OVER (ORDER BY p_type) - 1)::BIGINT, p_partkey FROM part
 UNION ALL SELECT 2, (dense_rank() OVER (ORDER BY (p_size - 1) // 10) - 1)::BIGINT, p_partkey FROM part""",
}
PAIRS = {"parts": PARTS, "customers": CUSTOMERS, "trade": TRADE, "users": USERS, "docs": DOCS, "pages": PAGES, "chat": CHAT, "tree": TREE}
NODES = {"customers": "SELECT count(*) FROM customer", "parts": "SELECT count(*) FROM part"}


def lens_ctes(name: str, seed: int = SEED) -> str:
    """CTEs members, sizes, comms of a graph's attribute lenses."""
    span = f"CASE WHEN n * 2 >= ({NODES[name]}) THEN {SPANS[2]} WHEN n * 5 >= ({NODES[name]}) THEN {SPANS[1]} ELSE {SPANS[0]} END"
    return f"""members AS (SELECT lens_id, comm_id, node_id, row_number() OVER (PARTITION BY lens_id, comm_id ORDER BY node_id) - 1 AS slot FROM ({GROUPS[name]})),
sizes AS (SELECT lens_id, comm_id, count(*) AS n FROM members GROUP BY lens_id, comm_id),
comms AS (SELECT lens_id, comm_id, n, (1 + u % ({span} - 1))::INTEGER AS alpha_ppm FROM {coin_sql("sizes", "u", str(base(seed, 1)), ["lens_id", "comm_id + 1"])})"""


def rr_stream(lo: int, hi: int, stream: int, out: str = "rr", anchors: str | None = None, seed: int = SEED, lens: int | None = None) -> str:
    """CTEs roots and sets (i, lens_id, comm_id, node_id) of one stream of reverse samples; edges, members and comms are there."""
    first = "roots" if out == "rr" else f"roots_{out}"
    grid = f"(SELECT i, lens_id, comm_id, n FROM range({lo}, {hi}) t(i), comms" + (f" WHERE lens_id = {lens})" if lens is not None else ")")
    drawn = coin_sql(grid, "r", str(base(seed, stream, ROOT)), ["i", "lens_id", "comm_id + 1"])
    keyed = coin_sql(f"(SELECT d.i, d.lens_id, d.comm_id, m.node_id FROM {drawn} d JOIN members m ON m.lens_id = d.lens_id AND m.comm_id = d.comm_id AND m.slot = d.r % d.n)", "g_key", str(base(seed, stream, EDGE)), ["lens_id", "i"])
    step = f"(SELECT w.i, w.lens_id, w.comm_id, w.g_key, e.src, e.dst, e.p_num, e.p_den FROM {out} w JOIN edges e ON e.dst = w.node_id" + (f" WHERE w.node_id NOT IN ({anchors})" if anchors else "") + ")"
    return f"""{first} AS (SELECT i, lens_id, comm_id, node_id, g_key FROM {keyed}),
{out} AS (SELECT i, lens_id, comm_id, node_id, g_key FROM {first} UNION SELECT i, lens_id, comm_id, src, g_key FROM {coin_sql(step, "c", "g_key", ["src", "dst"])} WHERE c * p_den < p_num * {FULL})"""


def rr_ctes(name: str, lo: int, hi: int, stream: int, anchors: str | None = None, seed: int = SEED) -> str:
    """CTEs edges, members, sizes, comms, roots, rr (i, lens_id, comm_id, node_id) of reverse samples."""
    return f"edges AS MATERIALIZED ({weighted(PAIRS[name])}), {lens_ctes(name, seed)}, {rr_stream(lo, hi, stream, 'rr', anchors, seed)}"


def greedy_ctes(sets: str, theta: int, steps: int, kind: str, lenses: list[int], c: float = 1.0, lens: int = 0, flat: bool = False, tag: str = "g") -> str:
    """CTEs {tag}_picks (rank, node_id): greedy steps over the sets of CTE ``sets``, with references in CTE refs(lens_id, ref).

    ``kind`` as in the objectives of the engine: 'lens', 'mean', 'surrogate' up to ``c``, or 'ratio'."""
    w = f"{'n' if flat else 'alpha_ppm * n / 1e6'} / {theta}.0"
    ref = {q: f"(SELECT ref FROM refs WHERE lens_id = {q})" for q in lenses}
    out = [f"{tag}s0 AS MATERIALIZED (SELECT DISTINCT r.i, r.lens_id, r.comm_id, r.node_id, {w} AS w FROM {sets} r JOIN comms USING (lens_id, comm_id))"]
    now = {q: "0.0" for q in lenses}
    for k in range(steps):
        adds = ", ".join(f"coalesce(sum(w) FILTER (WHERE lens_id = {q}), 0) AS a{q}" for q in lenses)
        if kind == "lens":
            gain, spare = f"a{lens}", f"a{lens}"
        elif kind == "mean":
            gain = spare = " + ".join(f"a{q}" for q in lenses)
        else:
            ratio, old = [f"({now[q]} + a{q}) / {ref[q]}" for q in lenses], [f"{now[q]} / {ref[q]}" for q in lenses]
            spare = " + ".join(f"a{q} / {ref[q]}" for q in lenses)
            if kind == "surrogate":
                gain = " + ".join(f"least({r}, {c})" for r in ratio) + " - (" + " + ".join(f"least({r}, {c})" for r in old) + ")"
            else:
                gain = f"least({', '.join(ratio)}) - least({', '.join(old)})"
        out.append(f"{tag}p{k} AS MATERIALIZED (SELECT node_id, {', '.join(f'a{q}' for q in lenses)} FROM (SELECT node_id, {adds} FROM {tag}s{k} GROUP BY node_id) ORDER BY round(({gain}) * 1e9) DESC, round(({spare}) * 1e9) DESC, node_id LIMIT 1)")
        out.append(f"{tag}s{k + 1} AS MATERIALIZED (SELECT * FROM {tag}s{k} WHERE (i, lens_id, comm_id) NOT IN (SELECT (i, lens_id, comm_id) FROM {tag}s{k} WHERE node_id = (SELECT node_id FROM {tag}p{k})))")
        now = {q: f"({now[q]} + (SELECT a{q} FROM {tag}p{k}))" for q in lenses}
    out.append(f"{tag}_picks AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {k + 1}::INTEGER AS rank, node_id FROM {tag}p{k}" for k in range(steps)) + ")")
    return ", ".join(out)


def top_seeds(k: int) -> str:
    """The k nodes of largest out-degree of CTE edges."""
    return f"SELECT src AS node_id FROM edges GROUP BY src ORDER BY count(*) DESC, src LIMIT {k}"
