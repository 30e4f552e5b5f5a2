"""DuckDB text for graphs and methods: recipes as CTEs, iterations as recursive CTEs over anchored edges.

Every text is built up from the same few pieces: v (id, pid), e (src, dst), walk
(src, dst, w with an anchor of weight 0 a vertex), then blocks, local ranks,
block scores and seeds on top. `iterate` writes one aggregating recursion.
"""

from __future__ import annotations

A = "0.85::DOUBLE"
B = "0.15::DOUBLE"

_UNDIRECT = "SELECT DISTINCT src, dst FROM (SELECT src, dst FROM links UNION ALL SELECT dst, src FROM links) WHERE src <> dst"
_HASH = "('0x' || substr(md5({}), 1, 15))::BIGINT"

LINKS = {
    "lattice": """
links AS (SELECT * FROM (
  SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events
  UNION ALL
  SELECT event_id, lead(event_id) OVER (PARTITION BY date_trunc('hour', ts) ORDER BY ts, event_id) FROM events WHERE event_type IN ('click', 'view')) WHERE dst IS NOT NULL)""",
    "copurchase": """
links AS (SELECT * FROM (
  SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst
  FROM lineitem WHERE l_shipdate < TIMESTAMP '1996-07-01') WHERE dst IS NOT NULL)""",
    "hub": """
links AS (SELECT (2::BIGINT << 56) | o_orderkey AS src, (1::BIGINT << 56) | o_custkey AS dst FROM orders
  UNION ALL SELECT (2::BIGINT << 56) | l_orderkey, (3::BIGINT << 56) | l_suppkey FROM lineitem WHERE l_linenumber = 1)""",
    "weblinks": f"""
hops AS (SELECT host, host || path AS page, host || unnest(CASE WHEN len(hrefs) = 0 THEN [NULL] ELSE hrefs END) AS target FROM (
  SELECT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path, regexp_extract_all(html, 'href="([^"]*)"', 1) AS hrefs FROM pages)),
links AS (SELECT {_HASH.format("page")} AS src, {_HASH.format("target")} AS dst FROM hops WHERE target IS NOT NULL)""",
}

EDGES = {g: f"e AS MATERIALIZED ({_UNDIRECT})" for g in LINKS} | {"weblinks": "e AS MATERIALIZED (SELECT DISTINCT src, dst FROM links WHERE src <> dst)"}


def pid(graph: str, scheme: str, p: int) -> str:
    if scheme == "mod":
        return f"id % {p}"
    if scheme == "range":
        return f"id * {p} // (SELECT count(*) FROM {'events' if graph == 'lattice' else 'part'})"
    if scheme == "attr":
        return {"lattice": f"(SELECT user_id FROM events WHERE event_id = id) % {p}", "copurchase": f"(id // 10) % {p}"}[graph]
    if scheme == "colocate":
        return f"coalesce((SELECT o_custkey FROM orders WHERE (2::BIGINT << 56) | o_orderkey = id), id & ((1::BIGINT << 56) - 1)) % {p}"
    raise ValueError(scheme)


def base(graph: str, scheme: str = "mod", p: int = 1) -> list[str]:
    ids = {"lattice": "SELECT event_id AS id FROM events", "weblinks": f"SELECT DISTINCT {_HASH.format('name')} AS id FROM (SELECT page AS name FROM hops UNION SELECT target FROM hops WHERE target IS NOT NULL)"}.get(graph, "SELECT DISTINCT src AS id FROM e")
    return [
        LINKS[graph],
        EDGES[graph],
        f"v AS MATERIALIZED (SELECT id, ({pid(graph, scheme, p)})::INTEGER AS pid FROM ({ids}))",
        "n AS (SELECT count(*)::DOUBLE AS n FROM v)",
        "walk AS MATERIALIZED (SELECT src, dst, 1::DOUBLE / count(*) OVER (PARTITION BY src) AS w FROM e UNION ALL SELECT id, id, 0 FROM v)",
    ]


def iterate(name: str, start: str, links: str, k: int, update: str, value: str = "pr", node: str = "id") -> str:
    """CTE `name`(node, value): k rounds of an aggregate over `links` (src, dst, w and more), one group a target."""
    return (
        f"{name}_r({node}, {value}, round) AS (SELECT {node}, {value}::DOUBLE, 0 FROM ({start}) UNION ALL "
        f"SELECT l.dst, {update}, max(r.round) + 1 FROM {name}_r r JOIN {links} l ON r.{node} = l.src WHERE r.round < {k} GROUP BY l.dst), "
        f"{name} AS MATERIALIZED (SELECT {node}, {value} FROM {name}_r WHERE round = {k})"
    )


def plain(k: int, start: str = "SELECT id, 1 / (SELECT n FROM n) AS pr FROM v", name: str = "ranks", alpha: str = A, rest: str = B) -> str:
    return iterate(name, start, "walk", k, f"{alpha} * sum(r.pr * l.w) + {rest} / (SELECT n FROM n)")


def local(iters: int = 40, dangling: str = "spread", rounds: int = 400, unit: str = "component") -> list[str]:
    """inside (local edges with anchors), blocks (id, block), held (id, pid, block, size, lp)."""
    lone = " + max(CASE WHEN l.lone THEN r.pr ELSE 0 END)" if dangling == "spread" else ""
    label = (
        "label_r(id, block, round) AS (SELECT id, id, 0 FROM v UNION ALL "
        f"SELECT l.dst, min(r.block), max(r.round) + 1 FROM label_r r JOIN (SELECT src, dst FROM near UNION ALL SELECT id, id FROM v) l ON r.id = l.src WHERE r.round < {rounds} GROUP BY l.dst), "
        f"blocks AS MATERIALIZED (SELECT id, block FROM label_r WHERE round = {rounds})"
    )
    if unit == "partition":
        label = "blocks AS MATERIALIZED (SELECT id, min(id) OVER (PARTITION BY pid) AS block FROM v)"
    return [
        "near AS MATERIALIZED (SELECT e.src, e.dst FROM e JOIN v a ON a.id = e.src JOIN v b ON b.id = e.dst WHERE a.pid = b.pid)",
        label,
        "sized AS MATERIALIZED (SELECT id, block, count(*) OVER (PARTITION BY block) AS size FROM blocks)",
        "inside AS MATERIALIZED (SELECT src, dst, w, size, lone FROM (SELECT src, dst, 1::DOUBLE / count(*) OVER (PARTITION BY src) AS w, false AS lone FROM near UNION ALL SELECT id, id, 0, id NOT IN (SELECT src FROM near) FROM v) x JOIN sized s ON s.id = x.dst)",
        iterate("lps", "SELECT id, 1::DOUBLE / size AS pr FROM sized", "inside", iters, f"{A} * (sum(r.pr * l.w){lone}) + {B} / max(l.size)"),
        "held AS MATERIALIZED (SELECT s.id, v.pid, s.block, s.size, x.pr AS lp FROM sized s JOIN lps x USING (id) JOIN v USING (id))",
        "s AS (SELECT count(DISTINCT block)::DOUBLE AS s FROM held)",
    ]


def start(kind: str) -> str:
    return "SELECT DISTINCT block, 1 / (SELECT s FROM s) AS br FROM held" if kind == "uniform" else "SELECT block, count(*) / (SELECT n FROM n) AS br FROM held GROUP BY block"


def transition(spread: str, multiplicity: bool = False) -> str:
    """CTE trans(src_block, dst_block, w)."""
    if spread == "native":
        return "trans AS MATERIALIZED (SELECT a.block AS src_block, b.block AS dst_block, sum(a.lp * w.w) AS w FROM walk w JOIN held a ON a.id = w.src JOIN held b ON b.id = w.dst WHERE w.src <> w.dst GROUP BY ALL)"
    pairs = "SELECT a.block AS src_block, b.block AS dst_block, count(*) AS c FROM e JOIN held a ON a.id = e.src JOIN held b ON b.id = e.dst WHERE a.block <> b.block GROUP BY ALL"
    each = "c" if multiplicity else "1"
    return f"trans AS MATERIALIZED (SELECT src_block, dst_block, {each}::DOUBLE / sum({each}) OVER (PARTITION BY src_block) AS w FROM ({pairs}))"


def block_phase(start_: str, spread: str, k: int = 9, name: str = "scores") -> list[str]:
    return [
        transition(spread),
        "blinks AS MATERIALIZED (SELECT src_block AS src, dst_block AS dst, w FROM trans UNION ALL SELECT DISTINCT block, block, 0 FROM held)",
        iterate(name, start(start_), "blinks", k, f"{A} * sum(r.br * l.w) + {B} / (SELECT s FROM s)", "br", "block"),
    ]


def seed(method: str, specs: dict) -> list[str]:
    """CTE seed(id, pr)."""
    spec = specs[method]
    made = [f"scores AS ({start(spec.start)})"] if spec.spread is None else block_phase(spec.start, spec.spread)
    return [*made, "seed AS MATERIALIZED (SELECT h.id, h.lp * c.br AS pr FROM held h JOIN scores c USING (block))"]


def text(parts: list[str], select: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(p.strip() for p in parts) + "\n" + select


RANKS = 'SELECT id, round(pr * (SELECT n FROM n), 6) AS pr FROM {}'
