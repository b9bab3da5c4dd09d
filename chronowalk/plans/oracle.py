"""SQL that another engine runs on the same tables, written from the definitions: candidate sets by a join on time,
samplers by joins on the tables they define, walks unrolled step by step."""

from __future__ import annotations

from ..operators.graph import BITS, LN2, LOG2E, TERMS
from ..sources.graphs import DAY, EVENT_TYPES, SCALE

LINE = "(SELECT *, l_orderkey * 1024 + row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice) AS line_id FROM lineitem)"
LINES = "SELECT line_id AS edge_id, {src} AS src, {dst} AS dst, epoch_us(l_shipdate) AS t FROM " + LINE + " JOIN orders ON o_orderkey = l_orderkey"
TWO_WAYS = "SELECT edge_id * 2 AS edge_id, src, dst, t FROM ({0}) UNION ALL SELECT edge_id * 2 + 1, dst, src, t FROM ({0})"
_CASE = "CASE event_type " + " ".join(f"WHEN '{x}' THEN {i}" for i, x in enumerate(EVENT_TYPES)) + " END"
EDGES = {
    "contact": "SELECT event_id AS edge_id, user_id AS src, nxt AS dst, epoch_us(ts) AS t FROM (SELECT *, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL AND nxt <> user_id",
    "basket": "SELECT line_id AS edge_id, l_partkey AS src, nxt AS dst, epoch_us(l_shipdate) AS t FROM (SELECT *, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_shipdate, line_id) AS nxt FROM " + LINE + ") WHERE nxt IS NOT NULL",
    "trade": TWO_WAYS.format(LINES.format(src="o_custkey * 2", dst="l_suppkey * 2 + 1")),
    "activity": TWO_WAYS.format(f"SELECT event_id AS edge_id, user_id * 2 AS src, CAST({_CASE} * 2 + 1 AS BIGINT) AS dst, epoch_us(ts) AS t FROM events"),
    "nation": LINES.format(src="CAST(c_nationkey AS BIGINT)", dst="CAST(s_nationkey AS BIGINT)") + " JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey",
}


def weight(kind: str, g: str, ties: str = "rank") -> str:
    return {
        "uniform": "1",
        "linear_rank": f"{ties}() OVER (PARTITION BY src ORDER BY t)",
        "linear_time": f"(t - (SELECT min(t) FROM edges)) // {DAY} + 1",
        "exponential": decay(f"((max(t) OVER (PARTITION BY src) - t)::DOUBLE / {SCALE[g]}::DOUBLE)"),
    }[kind]


def decay(x: str) -> str:
    """exp(-x) as an integer of scale 2^BITS, of + * / floor and shifts, as the engine has it."""
    n = f"CAST(floor({x} * {LOG2E!r}e0) AS BIGINT)"
    r = f"({x} - {n}::DOUBLE * {LN2!r}e0)"
    y = "1.0e0"
    for k in range(TERMS, 0, -1):
        y = f"(1.0e0 - ({r} / {float(k)!r}e0) * {y})"
    return f"(CAST(floor({y} * {float(1 << BITS):.1f}e0) AS BIGINT) >> CAST(least({n}, 62) AS BIGINT))"


def edges(g: str) -> str:
    return f"edges AS ({EDGES[g]})"


def prepared(g: str, kind: str) -> str:
    newest = "PARTITION BY src ORDER BY t DESC, dst, edge_id"
    return (
        f"{edges(g)}, weighed AS (SELECT *, CAST({weight(kind, g)} AS BIGINT) AS w FROM edges), "
        f"placed AS (SELECT *, row_number() OVER ({newest}) AS pos, CAST(sum(w) OVER ({newest} ROWS UNBOUNDED PRECEDING) AS BIGINT) AS cum_w, count(*) OVER (PARTITION BY src) AS deg FROM weighed), "
        "later AS (SELECT i.edge_id, count(*) AS m FROM edges i JOIN edges o ON o.src = i.dst AND o.t > i.t GROUP BY 1), "
        "pr AS (SELECT placed.*, coalesce(m, 0) AS m FROM placed LEFT JOIN later USING (edge_id))"
    )


def Salt(name: str, number: str) -> str:
    return f"{name}:' || {number} || '"


def u(salt: str, walk="walk_id", step="step", trial="0") -> str:
    return f"(CAST(('0x' || substr(md5(concat_ws('|', 42, {walk}, {step}, {trial}, '{salt}')), 1, 12)) AS BIGINT) / 281474976710656::DOUBLE)"


def pick(draw: str, total: str) -> str:
    return f"(CAST(floor({draw} * {total}) AS BIGINT) + 1)"


def alias(rows: str, groups: str) -> str:
    """Alias tables of ``rows(groups, slot, w)``."""
    by = f"PARTITION BY {groups}"
    bits = lambda x: f"length(ltrim(format('{{:b}}', {x}), '0'))"
    lose = f"{bits('n')} + {bits('every')} - 62"
    return (
        f"(SELECT {groups}, slot, CAST(own AS BIGINT) AS own, CAST(total AS BIGINT) AS total, CAST(coalesce(CASE WHEN heavy = 0 THEN lender WHEN own < total THEN after_ END, slot) AS BIGINT) AS alias_slot FROM ("
        f"SELECT *, CASE WHEN heavy = 0 THEN s ELSE total + lent - coalesce(reached, lent) END AS own FROM ("
        f"SELECT *, min(CASE WHEN heavy = 1 THEN slot END) OVER ({by} ORDER BY k1 DESC, heavy, slot ROWS UNBOUNDED PRECEDING) AS lender, "
        f"min(CASE WHEN heavy = 0 THEN lacked END) OVER ({by} ORDER BY k2 DESC, heavy, slot ROWS UNBOUNDED PRECEDING) AS reached, "
        f"min(CASE WHEN heavy = 1 THEN slot END) OVER ({by} ORDER BY slot DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS after_ FROM ("
        f"SELECT *, CASE WHEN heavy = 1 THEN lent ELSE lacked - (total - s) END AS k1, CASE WHEN heavy = 1 THEN lent ELSE lacked END AS k2 FROM ("
        f"SELECT *, sum(CASE WHEN heavy = 0 THEN total - s ELSE 0 END) OVER ({by} ORDER BY slot ROWS UNBOUNDED PRECEDING) AS lacked, "
        f"sum(CASE WHEN heavy = 1 THEN s - total ELSE 0 END) OVER ({by} ORDER BY slot ROWS UNBOUNDED PRECEDING) AS lent FROM ("
        f"SELECT *, CAST(s > total AS INT) AS heavy FROM (SELECT *, n * w AS s, sum(w) OVER ({by}) AS total FROM (SELECT * EXCLUDE (w), w >> greatest(0, {lose}) AS w FROM (SELECT *, count(*) OVER ({by}) AS n, CAST(sum(w) OVER ({by}) AS BIGINT) AS every FROM {rows})))))))))"
    )


TS = {"sqrt": "greatest(1, CAST(floor(sqrt(deg)) AS BIGINT))"}


def ts(size) -> str:
    return TS.get(size, str(size))


def pat(size="sqrt") -> str:
    return (
        f"pe AS (SELECT *, sum(w) OVER (PARTITION BY src, trunk ORDER BY pos ROWS UNBOUNDED PRECEDING) AS trunk_cum FROM (SELECT *, {ts(size)} AS ts, (pos - 1) // {ts(size)} AS trunk FROM pr)), "
        "pt AS (SELECT src, trunk, min(pos) AS start, count(*) AS len, CAST(sum(w) AS BIGINT) AS w, max(cum_w) AS cum_w FROM pe GROUP BY 1, 2), "
        f"ps AS {alias('(SELECT src, trunk, (pos - 1) % ts AS slot, w FROM pe)', 'src, trunk')}"
    )


def hpat() -> str:
    size = "(1::BIGINT << k)"
    return (
        f"lv AS (SELECT src, k, (pos - 1) // {size} AS i, (pos - 1) % {size} AS slot, w FROM (SELECT *, unnest(range(0, CAST(floor(log2(deg)) AS INT) + 1))::INT AS k FROM pr) WHERE (pos - 1) // {size} < deg // {size}), "
        "ht AS (SELECT src, k, i, i * count(*) + 1 AS start, count(*) AS len, CAST(sum(w) AS BIGINT) AS w FROM lv GROUP BY 1, 2, 3), "
        f"hs AS {alias('(SELECT * FROM lv WHERE k > 0)', 'src, k, i')}"
    )


PIECES = "(SELECT m, k::INT AS k, (m >> (k + 1)) * 2 AS i FROM (SELECT m, unnest(range(0, 41)) AS k FROM {0}) WHERE (m >> k) & 1 = 1)"


def sample(sampler: str, f: str, trials: bool = False) -> str:
    """``walk_id, step, edge_id`` from a frontier."""
    total = f"(SELECT f.*, {pick(u('piece'), 'cum_w')} AS r FROM {f} f JOIN pr ON pr.src = cur AND pr.pos = f.m)"
    if sampler in ("scan", "its"):
        return f"SELECT walk_id, step, e.edge_id FROM {total} f ASOF JOIN (SELECT src, cum_w, edge_id FROM pr WHERE w > 0) e ON e.src = f.cur AND e.cum_w >= f.r"
    if sampler == "race":
        return f"SELECT walk_id, step, min_by(edge_id, (-ln({u(Salt('race', 'edge_id'))}) / w, edge_id)) AS edge_id FROM {f} f JOIN (SELECT src, pos, w, edge_id FROM pr) e ON e.src = cur AND e.pos <= f.m GROUP BY 1, 2"
    if sampler == "rejection":
        tries = f"(SELECT f.*, most, trial, {pick(u(Salt('slot', 'trial')), 'f.m')} AS spot FROM (SELECT *, unnest(range(0, 200)) AS trial FROM {f}) f JOIN (SELECT src, w AS most FROM pr WHERE pos = 1) t ON t.src = cur)"
        return f"SELECT walk_id, step, min_by(edge_id, trial) AS edge_id FROM {tries} f JOIN (SELECT src, pos, w, edge_id FROM pr) e ON e.src = cur AND e.pos = spot WHERE {u(Salt('coin', 'trial'))} * most < w GROUP BY 1, 2"
    if sampler == "pat":
        t = f"(SELECT f.*, trunk, start, len, r - (t.cum_w - t.w) AS rest, start + len - 1 > m AS cut FROM {total} f JOIN pt t ON t.src = cur AND r > t.cum_w - t.w AND r <= t.cum_w)"
        whole = f"(SELECT f.*, {pick(u('slot'), 'len')} - 1 AS slot FROM {t} f WHERE NOT cut)"
        return (
            f"SELECT walk_id, step, edge_id FROM {t} f JOIN (SELECT src, trunk, edge_id, w, trunk_cum FROM pe) e ON e.src = cur AND e.trunk = f.trunk AND rest > trunk_cum - w AND rest <= trunk_cum WHERE cut UNION ALL "
            f"SELECT walk_id, step, e.edge_id FROM {whole} f JOIN ps s ON s.src = cur AND s.trunk = f.trunk AND s.slot = f.slot JOIN (SELECT src, pos, edge_id FROM pr) e ON e.src = cur AND e.pos = start + CASE WHEN {u('coin')} * total < own THEN f.slot ELSE alias_slot END"
        )
    if sampler == "alias":
        chosen = f"(SELECT f.*, {pick(u('slot'), 'f.m')} - 1 AS slot FROM {f} f)"
        return f"SELECT walk_id, step, e.edge_id FROM {chosen} f JOIN av s ON s.src = cur AND s.m = f.m AND s.slot = f.slot JOIN (SELECT src, pos, edge_id FROM pr) e ON e.src = cur AND e.pos = 1 + CASE WHEN {u('coin')} * s.total < own THEN f.slot ELSE alias_slot END"
    keys = "walk_id, step" + (", trial" if trials else "")
    try_ = "trial" if trials else "0"
    keyed = ", ".join(f"f.{k}" for k in keys.split(", "))
    rows = f"(SELECT {keyed}, f.cur, p.k, p.i, t.w, sum(t.w) OVER (PARTITION BY {keys} ORDER BY p.k DESC ROWS UNBOUNDED PRECEDING) AS cum, sum(t.w) OVER (PARTITION BY {keys}) AS total FROM {f} f JOIN {PIECES.format('(SELECT DISTINCT m FROM ' + f + ')')} p USING (m) JOIN ht t ON t.src = f.cur AND t.k = p.k AND t.i = p.i)"
    piece = f"(SELECT *, {pick(u('slot', trial=try_), '(1::BIGINT << k)')} - 1 AS slot FROM {rows} WHERE cum >= {pick(u('piece', trial=try_), 'total')} AND cum - w < {pick(u('piece', trial=try_), 'total')})"
    at = f"(SELECT {keyed}, f.cur, f.i * (1::BIGINT << f.k) + 1 + CASE WHEN own IS NULL OR {u('coin', trial=try_)} * s.total < own THEN f.slot ELSE alias_slot END AS spot FROM {piece} f LEFT JOIN hs s ON s.src = cur AND s.k = f.k AND s.i = f.i AND s.slot = f.slot)"
    return f"SELECT {keys}, edge_id FROM {at} f JOIN (SELECT src, pos, edge_id FROM pr) e ON e.src = cur AND e.pos = spot"


def tables(sampler: str, size="sqrt") -> str:
    versions = "(SELECT r.src, r.m, pos - 1 AS slot, w FROM (SELECT dst AS src, m FROM pr WHERE m > 0 UNION SELECT src, deg FROM pr) r JOIN (SELECT src, pos, w FROM pr) e ON e.src = r.src AND pos <= r.m)"
    return {"pat": ", " + pat(size), "hpat": ", " + hpat(), "hpat_noaux": ", " + hpat(), "alias": f", av AS {alias(versions, 'src, m')}"}.get(sampler, "")


ARRIVALS = "arr AS (SELECT edge_id AS walk_id, 0 AS step, dst AS cur, m FROM pr WHERE m > 0)"


def sample_query(g: str, kind: str, sampler: str) -> str:
    return f"WITH {prepared(g, kind)}{tables(sampler)}, {ARRIVALS} SELECT walk_id AS edge_id, edge_id AS chosen_edge_id FROM ({sample(sampler, 'arr')})"


def walk_ctes(g: str, kind: str, sampler: str, length: int, walks: int = 1, starts: str | None = None, tail: str = "", size="sqrt", go: str = "TRUE", only: str = "TRUE") -> str:
    begin = f"SELECT src * {walks} + r AS walk_id, 0 AS step, NULL::BIGINT AS prev, src AS cur, deg AS m FROM (SELECT DISTINCT src, deg FROM pr WHERE {only}), (SELECT unnest(range(0, {walks})) AS r)"
    if starts:
        begin = f"SELECT edge_id AS walk_id, 0 AS step, src AS prev, dst AS cur, m FROM pr WHERE {starts}"
    ctes = [f"WITH {prepared(g, kind)}{tables(sampler, size)}, f0 AS MATERIALIZED ({begin})"]
    for n in range(length):
        ctes.append(f"h{n} AS MATERIALIZED (SELECT x.walk_id, x.step, p.src, p.dst, p.t, p.m FROM ({sample(sampler, f'(SELECT * FROM f{n} WHERE m > 0 AND {go})')}) x JOIN pr p USING (edge_id))")
        ctes.append(f"f{n + 1} AS MATERIALIZED (SELECT walk_id, step + 1 AS step, src AS prev, dst AS cur, m FROM h{n} WHERE m > 0)")
    union = " UNION ALL ".join(f"SELECT walk_id, step, src, dst, t FROM h{n}" for n in range(length))
    return ", ".join([*ctes, f"walks AS ({union})"]) + tail


def node2vec_walk(g: str, length: int, p: float, q: float, trials: int = 80) -> str:
    most = max(1 / p, 1, 1 / q)
    ctes = [f"WITH {prepared(g, 'exponential')}, {hpat()}, adj AS (SELECT DISTINCT src, dst FROM edges), f0 AS MATERIALIZED (SELECT src AS walk_id, 0 AS step, NULL::BIGINT AS prev, src AS cur, deg AS m FROM (SELECT DISTINCT src, deg FROM pr))"]
    for n in range(length):
        asked = f"(SELECT walk_id, {n} AS step, trial, cur, m FROM f{n}, (SELECT unnest(range(0, {trials}))::INT AS trial) WHERE m > 0)"
        ctes.append(f"a{n} AS MATERIALIZED {asked}")
        beta = f"CASE WHEN f.prev IS NULL THEN {most} WHEN f.prev = p.dst THEN {1 / p} WHEN adj.src IS NOT NULL THEN 1.0 ELSE {1 / q} END"
        kept = f"SELECT x.walk_id, x.step, x.trial, x.edge_id FROM ({sample('hpat', f'a{n}', trials=True)}) x JOIN f{n} f USING (walk_id) JOIN pr p USING (edge_id) LEFT JOIN adj ON adj.src = f.prev AND adj.dst = p.dst WHERE {u('beta', 'x.walk_id', 'x.step', 'x.trial')} * {most} <= {beta}"
        ctes.append(f"h{n} AS MATERIALIZED (SELECT b.walk_id, b.step, p.src, p.dst, p.t, p.m FROM (SELECT walk_id, step, min_by(edge_id, trial) AS edge_id FROM ({kept}) GROUP BY 1, 2) b JOIN pr p USING (edge_id))")
        ctes.append(f"f{n + 1} AS MATERIALIZED (SELECT walk_id, step + 1 AS step, src AS prev, dst AS cur, m FROM h{n} WHERE m > 0)")
    union = " UNION ALL ".join(f"SELECT walk_id, step, src, dst, t FROM h{n}" for n in range(length))
    return ", ".join([*ctes, f"walks AS ({union})"]) + " SELECT * FROM walks"


def long_walk(g: str, kind: str, length: int) -> str:
    """Walks by inverse transform from every vertex, as a recursion instead of unrolled."""
    pr = prepared(g, kind).replace("pr AS (SELECT placed", "pr AS MATERIALIZED (SELECT placed")
    start = f"SELECT e.src AS walk_id, 0 AS step, e.src, e.dst, e.t, e.m FROM (SELECT src AS v, {pick(u('piece', 'src', '0'), 'cum_w')} AS r FROM pr WHERE pos = deg) f JOIN pr e ON e.src = f.v AND r > e.cum_w - e.w AND r <= e.cum_w"
    drawn = f"SELECT h.walk_id, h.step + 1 AS step, h.dst AS v, {pick(u('piece', 'h.walk_id', 'h.step + 1'), 'x.cum_w')} AS r FROM hops h JOIN pr x ON x.src = h.dst AND x.pos = h.m WHERE h.m > 0 AND h.step < {length - 1}"
    return f"WITH RECURSIVE {pr}, hops(walk_id, step, src, dst, t, m) AS ({start} UNION ALL SELECT f.walk_id, f.step, e.src, e.dst, e.t, e.m FROM ({drawn}) f JOIN pr e ON e.src = f.v AND f.r > e.cum_w - e.w AND f.r <= e.cum_w) SELECT walk_id, step, src, dst, t FROM hops"
