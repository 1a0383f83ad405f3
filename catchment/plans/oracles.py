"""DuckDB SQL that recomputes results from the given tables alone. Shares no code with the operators.

A label is one number, distance times ``K`` plus owner. Sweeps are recursions with replacement by key.
"""

from __future__ import annotations

K = 10**10
TARGET = 2 * 10**9 + 1

_POS = """pos AS (SELECT 1000000000 + c_custkey AS vid, c_nationkey AS nation, CAST(round(c_acctbal * 100) AS BIGINT) AS cents, false AS is_facility FROM customer
  UNION ALL SELECT 2000000000 + s_suppkey, s_nationkey, CAST(round(s_acctbal * 100) AS BIGINT), true FROM supplier)"""


def _roads(pairs: str) -> str:
    return f"""raw_pairs AS ({pairs}),
roads AS (SELECT row_number() OVER (ORDER BY u, v) AS eid, u, v, w FROM
  (SELECT least(u, v) AS u, greatest(u, v) AS v, CAST(min(w) AS BIGINT) AS w FROM raw_pairs WHERE u <> v AND w >= 0 GROUP BY 1, 2))"""


def corridor() -> str:
    return f"""{_POS},
sites AS (SELECT vid, is_facility, CAST(1 AS BIGINT) AS demand FROM pos),
{_roads('''SELECT vid AS u, lead(vid) OVER n AS v, greatest(lead(cents) OVER n - cents, 1) AS w FROM pos WINDOW n AS (PARTITION BY nation ORDER BY cents, vid)
  UNION ALL SELECT last, lead(first) OVER (ORDER BY nation), 100000 FROM
    (SELECT nation, arg_min(vid, cents * 10000000000 + vid) AS first, arg_max(vid, cents * 10000000000 + vid) AS last FROM pos GROUP BY nation)
  UNION ALL SELECT 1000000000 + o_custkey, 2000000000 + l_suppkey, min(CAST(round(l_quantity * 100) AS BIGINT)) * 100 FROM lineitem JOIN orders ON l_orderkey = o_orderkey
    WHERE l_discount >= 0.095 AND l_quantity >= 49 GROUP BY 1, 2''')}"""


def freight() -> str:
    return f"""lines AS (SELECT 3000000000 + l_orderkey AS u, 4000000000 + l_partkey AS v, CAST(l_quantity AS BIGINT) AS w, p_size = 1 AS f FROM lineitem JOIN part ON l_partkey = p_partkey),
sites AS (SELECT DISTINCT vid, f AS is_facility, CAST(1 AS BIGINT) AS demand FROM (SELECT u AS vid, false AS f FROM lines UNION ALL SELECT v, f FROM lines)),
{_roads('SELECT u, v, w FROM lines')}"""


def trade() -> str:
    return f"""{_POS},
sites AS (SELECT vid, is_facility, CAST(1 AS BIGINT) AS demand FROM pos),
{_roads('SELECT 1000000000 + o_custkey AS u, 2000000000 + l_suppkey AS v, CAST(l_quantity AS BIGINT) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey')}"""


def walk() -> str:
    return f"""sites AS (SELECT DISTINCT 5000000000 + user_id AS vid, (5000000000 + user_id) % 10 = 0 AS is_facility, CAST(1 AS BIGINT) AS demand FROM events),
{_roads('SELECT 5000000000 + lag(user_id) OVER (ORDER BY ts, event_id) AS u, 5000000000 + user_id AS v, CAST(round(value * 100) AS BIGINT) + 1 AS w FROM events')}"""


def coverage() -> str:
    return f"""members AS (SELECT DISTINCT 2000000000 + l_suppkey AS s, 4000000000 + l_partkey AS e FROM lineitem),
{_roads('SELECT DISTINCT 8000000000 AS u, s AS v, 4 AS w FROM members UNION ALL SELECT s, e, 1 FROM members UNION ALL SELECT DISTINCT e, e + 5000000000, 2 FROM members')}"""


def arcs(roads: str = "roads", name: str = "arcs", weight: str = "w") -> str:
    return f"{name} AS (SELECT u AS src, v AS dst, {weight} AS w, eid FROM {roads} UNION ALL SELECT v, u, {weight}, eid FROM {roads})"


def labels(name: str = "labels", arcs: str = "arcs", sites: str = "sites") -> str:
    """``name: vid, d, owner`` by one sweep from all facilities."""
    return f"""{name}_c(vid, c) USING KEY (vid) AS (SELECT vid, vid FROM {sites} WHERE is_facility
  UNION SELECT a.dst, min(t.c + a.w * {K}) FROM {name}_c t JOIN {arcs} a ON a.src = t.vid LEFT JOIN recurring.{name}_c r ON r.vid = a.dst
    WHERE (r.c IS NULL OR t.c + a.w * {K} < r.c) AND a.dst NOT IN (SELECT vid FROM {sites} WHERE is_facility) GROUP BY a.dst),
{name} AS (SELECT vid, c // {K} AS d, c % {K} AS owner FROM {name}_c)"""


def distances(name: str = "tdist", arcs: str = "arcs", source: int | str = TARGET) -> str:
    return f"""{name}(vid, d) USING KEY (vid) AS (SELECT CAST({source} AS BIGINT), CAST(0 AS BIGINT)
  UNION SELECT a.dst, min(t.d + a.w) FROM {name} t JOIN {arcs} a ON a.src = t.vid LEFT JOIN recurring.{name} r ON r.vid = a.dst WHERE r.d IS NULL OR t.d + a.w < r.d GROUP BY a.dst)"""


def keyed_labels(name: str, cands: str, arcs: str = "arcs", sites: str = "sites") -> str:
    """``name: k, vid, c``: for each candidate road ``k``, labels swept from scratch with that road at zero."""
    return f"""{name}(k, vid, c) USING KEY (k, vid) AS (SELECT e.eid, s.vid, s.vid FROM {cands} e, {sites} s WHERE s.is_facility
  UNION SELECT t.k, a.dst, min(t.c + CASE WHEN a.eid = t.k THEN 0 ELSE a.w END * {K}) FROM {name} t JOIN {arcs} a ON a.src = t.vid LEFT JOIN recurring.{name} r ON r.k = t.k AND r.vid = a.dst
    WHERE (r.c IS NULL OR t.c + CASE WHEN a.eid = t.k THEN 0 ELSE a.w END * {K} < r.c) AND a.dst NOT IN (SELECT vid FROM {sites} WHERE is_facility) GROUP BY t.k, a.dst)"""


#: All roads can be upgraded.
CANDS = "cands AS (SELECT eid, u, v, w FROM roads WHERE w > 0)"


def changed_labels(name: str, cands: str = "cands", arcs: str = "arcs", labels: str = "labels", sites: str = "sites") -> str:
    """``name: k, vid, c``: what changes when road ``k`` alone goes to zero, spread from its worse-served end under the cap of the old labels."""
    return f"""{name}_base AS (SELECT vid, d * {K} + owner AS c FROM {labels}),
{name}(k, vid, c) USING KEY (k, vid) AS (SELECT e.eid, CASE WHEN a.c <= b.c THEN e.v ELSE e.u END, least(a.c, b.c) FROM {cands} e JOIN {name}_base a ON a.vid = e.u JOIN {name}_base b ON b.vid = e.v
    WHERE a.c <> b.c AND CASE WHEN a.c <= b.c THEN e.v ELSE e.u END NOT IN (SELECT vid FROM {sites} WHERE is_facility)
  UNION SELECT t.k, a.dst, min(t.c + a.w * {K}) FROM {name} t JOIN {arcs} a ON a.src = t.vid JOIN {name}_base l ON l.vid = a.dst LEFT JOIN recurring.{name} r ON r.k = t.k AND r.vid = a.dst
    WHERE t.c + a.w * {K} < l.c AND (r.c IS NULL OR t.c + a.w * {K} < r.c) AND a.dst NOT IN (SELECT vid FROM {sites} WHERE is_facility) GROUP BY t.k, a.dst)"""


def rounds(budget: int, target: int | str = TARGET, tag: str = "") -> str:
    """CTEs ``pick_1`` ... : (eid, edist, size_before, size) of each round, sizes from the labels that each candidate changes; ``tag`` tells searches apart."""
    t, out = tag, []
    out.append(f"size{t}_0 AS (SELECT count(*) AS size FROM labels l JOIN sites s USING (vid) WHERE l.owner = {target} AND NOT s.is_facility)")
    out.append(f"now{t}_1 AS (SELECT vid, d, owner FROM labels)")
    chosen = "SELECT CAST(NULL AS BIGINT) AS eid WHERE false"
    for r in range(1, budget + 1):
        before = f"size{t}_0" if r == 1 else f"pick{t}_{r - 1}"
        out.append(f"taken{t}_{r} AS ({chosen})")
        out.append(arcs(f"(SELECT eid, u, v, CASE WHEN eid IN (SELECT eid FROM taken{t}_{r}) THEN 0 ELSE w END AS w FROM roads)", f"arcs{t}_{r}"))
        out.append(f"cands{t}_{r} AS (SELECT * FROM cands WHERE w > 0 AND eid NOT IN (SELECT eid FROM taken{t}_{r}))")
        out.append(changed_labels(f"lab{t}_{r}", f"cands{t}_{r}", f"arcs{t}_{r}", f"now{t}_{r}"))
        out.append(distances(f"td{t}_{r}", f"arcs{t}_{r}", target))
        out.append(f"""pick{t}_{r} AS (SELECT c.eid, c.u, c.v, c.w, least(a.d, b.d) AS edist, CAST((SELECT size FROM {before}) + coalesce(z.gain, 0) AS BIGINT) AS size
  FROM cands{t}_{r} c JOIN td{t}_{r} a ON a.vid = c.u JOIN td{t}_{r} b ON b.vid = c.v
  LEFT JOIN (SELECT k, sum(CAST(x.c % {K} = {target} AS INT) - CAST(l.owner = {target} AS INT)) AS gain FROM lab{t}_{r} x JOIN now{t}_{r} l USING (vid) JOIN sites USING (vid) WHERE NOT is_facility GROUP BY k) z ON z.k = c.eid
  ORDER BY size DESC, edist, c.eid LIMIT 1)""")
        out.append(f"now{t}_{r + 1} AS (SELECT l.vid, coalesce(x.c // {K}, l.d) AS d, coalesce(x.c % {K}, l.owner) AS owner FROM now{t}_{r} l LEFT JOIN (SELECT vid, c FROM lab{t}_{r} WHERE k = (SELECT eid FROM pick{t}_{r})) x USING (vid))")
        chosen = f"SELECT eid FROM taken{t}_{r} UNION ALL SELECT eid FROM pick{t}_{r}"
    return ",\n".join(out)


def query(select: str, *ctes: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(ctes) + "\n" + select


def picked(budget: int, tag: str = "") -> str:
    """Rows of a search's rounds."""
    return " UNION ALL ".join(
        f"SELECT {r} AS round, p.eid, p.u, p.v, p.w, CAST(p.edist AS BIGINT) AS edist, CAST(b.size AS BIGINT) AS size_before, CAST(p.size AS BIGINT) AS size_after, CAST(p.size - b.size AS BIGINT) AS gain FROM pick{tag}_{r} p, {f'size{tag}_0' if r == 1 else f'pick{tag}_{r - 1}'} b"
        for r in range(1, budget + 1)
    )


def greedy(budget: int) -> str:
    return query(picked(budget), corridor(), arcs(), labels(), CANDS, rounds(budget))


def target(k: int) -> str:
    """The k-th facility of the draw (from 0)."""
    return f"(SELECT vid FROM sites WHERE is_facility ORDER BY md5('0:' || vid), vid LIMIT 1 OFFSET {k})"


def greedy_of_targets(budget: int, targets: int) -> str:
    """``run, target`` and the rounds of searches from several drawn targets."""
    parts = [f"SELECT {i} AS run, {target(i)} AS target, p.* FROM ({picked(budget, f't{i}')}) p" for i in range(targets)]
    return query(" UNION ALL ".join(parts), corridor(), arcs(), labels(), CANDS, *(rounds(budget, target(i), f"t{i}") for i in range(targets)))
