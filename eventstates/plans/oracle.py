"""SQL for DuckDB that says independently what the relational queries compute."""

from __future__ import annotations

from .machine import NEVER, StateMachine, micro_bits

PRIME, STRETCH = 2147483647, 40
HOUR, DAY, SECOND = 3_600_000_000, 86_400_000_000, 1_000_000
EVENT_SOURCE = "SELECT 0 AS seq_id, epoch_us(ts) // {w} AS bin, event_type AS event FROM events WHERE ts IS NOT NULL AND event_type IS NOT NULL"
SOURCES = {
    "events": EVENT_SOURCE,
    "orders": "SELECT 0 AS seq_id, epoch_us(o_orderdate) // {w} AS bin, o_orderpriority AS event FROM orders",
    "brands": "SELECT 0 AS seq_id, epoch_us(l_shipdate) // {w} AS bin, p_brand AS event FROM lineitem JOIN part ON l_partkey = p_partkey",
    "nations": "SELECT 0 AS seq_id, epoch_us(o_orderdate) // {w} AS bin, n_name AS event FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey",
    "replay": """SELECT 0 AS seq_id, d.e // {w} AS bin, 'e' || d.j AS event FROM (
  SELECT e, s, j, ((e * 8 + j + 1) * 48271 % 2147483647) * 69621 % 2147483647 % 1000 AS dice FROM planted CROSS JOIN (SELECT unnest(generate_series(0, 7)) AS j)
) d JOIN rates ON rates.s = d.s AND rates.j = d.j WHERE d.dice < rates.p""",
    "conversations": "SELECT conv_id AS seq_id, turn // {w} AS bin, role AS event FROM conversations",
}


def ticks_cte(source: str = "events", width: int = HOUR, mode: str = "binned") -> str:
    """CTEs ``a`` (j, event), ``p`` (seq_id, bin, j) and ``ticks`` (seq_id, t, present list)."""
    log = SOURCES[source].format(w=width)
    head = f"""src AS ({log}), a AS (
  SELECT event, dense_rank() OVER (ORDER BY event) - 1 AS j FROM (SELECT DISTINCT event FROM src)
), p AS (
  SELECT DISTINCT seq_id, bin, j FROM src JOIN a USING (event)
), g AS (
  SELECT seq_id, bin, list_sort(list(j)) AS present FROM p GROUP BY seq_id, bin
), """
    if mode == "compact":
        return head + "ticks AS (SELECT seq_id, CAST(row_number() OVER (PARTITION BY seq_id ORDER BY bin) AS BIGINT) AS t, present FROM g)"
    return (
        head
        + """z AS (
  SELECT unnest(generate_series((SELECT min(bin) FROM g), (SELECT max(bin) FROM g))) AS bin
), q AS (
  SELECT DISTINCT seq_id FROM g
), ticks AS (
  SELECT q.seq_id, CAST(z.bin - (SELECT min(bin) FROM g) + 1 AS BIGINT) AS t, coalesce(g.present, []) AS present
  FROM q CROSS JOIN z LEFT JOIN g ON g.seq_id = q.seq_id AND g.bin = z.bin
)"""
    )


def ticks_sql(source: str = "events", width: int = HOUR, mode: str = "binned") -> str:
    return f"WITH {ticks_cte(source, width, mode)} SELECT CAST(seq_id AS BIGINT) AS seq_id, t, array_to_string(present, ',') AS present, CAST(len(present) AS BIGINT) AS n_types FROM ticks"


ALPHABET = "SELECT CAST(dense_rank() OVER (ORDER BY event_type) - 1 AS INTEGER) AS event_idx, event_type AS event FROM (SELECT DISTINCT event_type FROM events)"
PATTERNS = f"WITH {ticks_cte()} SELECT array_to_string(present, ',') AS present, CAST(count(*) AS BIGINT) AS n_ticks FROM ticks GROUP BY 1"
RUNS = f"""WITH {ticks_cte()}, l AS (
  SELECT *, CASE WHEN lag(present) OVER (ORDER BY t) = present THEN 0 ELSE 1 END AS fresh FROM ticks
), r AS (
  SELECT *, sum(fresh) OVER (ORDER BY t) AS run FROM l
)
SELECT CAST(min(t) AS BIGINT) AS start_t, CAST(count(*) AS BIGINT) AS len, array_to_string(any_value(present), ',') AS present FROM r GROUP BY run"""

_BITS = "(CASE WHEN {n} = 0 THEN 0 ELSE -{n} * log2({n}::DOUBLE / {d}) END)"


def own_bits(n1: str, n: str) -> str:
    """Bits of n1 ones among n under their own rate."""
    return f"({_BITS.format(n=n1, d=n)} + {_BITS.format(n=f'({n} - {n1})', d=n)})"


#: ticks per segment (a day of hours) and counts per segment and type, with zeros
DAYS = f"""{ticks_cte()}, d AS (
  SELECT (t - 1) // 24 AS day, count(*) AS n FROM ticks GROUP BY 1
), x AS (
  SELECT (t - 1) // 24 AS day, unnest(present) AS j FROM ticks
), c AS (
  SELECT d.day, d.n, a.j, count(x.j) AS n1 FROM d CROSS JOIN a LEFT JOIN x ON x.day = d.day AND x.j = a.j GROUP BY 1, 2, 3
)"""
FIT_DAYS = f"WITH {DAYS} SELECT CAST(day AS BIGINT) AS day, CAST(j AS INTEGER) AS event_idx, CAST(n1 AS BIGINT) AS n_present, round(n1::DOUBLE / n, 9) AS p FROM c"
BITS_DAYS = f"WITH {DAYS} SELECT CAST(day AS BIGINT) AS day, round(sum({own_bits('n1', 'n')}), 6) AS bits FROM c GROUP BY day"
PENALTIES = f"""WITH {DAYS}, s AS (
  SELECT x.day, sum({own_bits('(x.n1 + y.n1)', '(x.n + y.n)')} - {own_bits('x.n1', 'x.n')} - {own_bits('y.n1', 'y.n')}) AS penalty
  FROM c x JOIN c y ON y.day = x.day + 1 AND y.j = x.j GROUP BY x.day
) SELECT CAST(day AS BIGINT) AS day, round(penalty, 6) + 0.0 AS penalty FROM s"""
_CLAMPED = "greatest(1e-6::DOUBLE, least(1 - 1e-6::DOUBLE, {}))"
DIVERGENCES = f"""WITH {DAYS}, m AS (
  SELECT day, j, {_CLAMPED.format('n1::DOUBLE / n')} AS p FROM c
) SELECT CAST(x.day AS BIGINT) AS day, CAST(y.day AS BIGINT) AS other,
  round(sum((x.p - y.p) * (log2(x.p) - log2(y.p))), 6) + 0.0 AS event_kl,
  round(sum((x.p - y.p) * (log2(x.p) - log2(y.p)) + (y.p - x.p) * (log2(1 - x.p) - log2(1 - y.p))), 6) + 0.0 AS bernoulli_kl
FROM m x JOIN m y ON x.j = y.j AND x.day < y.day GROUP BY 1, 2"""

PAIRS = f"""{ticks_cte()}, n AS (SELECT count(*) AS n FROM ticks), y AS (
  SELECT t, unnest(present) AS j FROM ticks
), o AS (
  SELECT a.j, count(y.j) AS ones FROM a LEFT JOIN y USING (j) GROUP BY 1
), b AS (
  SELECT x.j AS l, z.j, count(*) AS both_ FROM y x JOIN y z ON x.t = z.t AND x.j <> z.j GROUP BY 1, 2
), w AS (
  SELECT u.j AS l, v.j, coalesce(b.both_, 0) AS n11, u.ones - coalesce(b.both_, 0) AS n10, v.ones - coalesce(b.both_, 0) AS n01,
         n.n - u.ones - v.ones + coalesce(b.both_, 0) AS n00, u.ones AS nl, v.ones AS nj, n.n
  FROM o u JOIN o v ON u.j <> v.j LEFT JOIN b ON b.l = u.j AND b.j = v.j CROSS JOIN n
)"""
PAIR_STATISTICS = f"WITH {PAIRS} SELECT CAST(l AS INTEGER) AS parent, CAST(j AS INTEGER) AS child, CAST(n11 AS BIGINT) AS n11, CAST(n10 AS BIGINT) AS n10, CAST(n01 AS BIGINT) AS n01, CAST(n00 AS BIGINT) AS n00 FROM w"
CONDITIONALS = f"""WITH {PAIRS} SELECT CAST(l AS INTEGER) AS parent, CAST(j AS INTEGER) AS child,
  round(CASE WHEN nl = 0 THEN nj::DOUBLE / n ELSE n11::DOUBLE / nl END, 9) AS p_if_present,
  round(CASE WHEN nl = n THEN nj::DOUBLE / n ELSE n01::DOUBLE / (n - nl) END, 9) AS p_if_absent FROM w"""
TREE_WEIGHTS = f"""WITH {PAIRS} SELECT CAST(l AS INTEGER) AS parent, CAST(j AS INTEGER) AS child, round(0.0 - {own_bits('n11', 'nl')} - {own_bits('n01', '(n - nl)')}, 6) + 0.0 AS log2w FROM w
UNION ALL SELECT CAST(-1 AS INTEGER), CAST(j AS INTEGER), round(0.0 - {own_bits('ones', 'n')}, 6) + 0.0 FROM o CROSS JOIN n"""
MUTUAL = f"""WITH {PAIRS} SELECT CAST(l AS INTEGER) AS parent, CAST(j AS INTEGER) AS child,
  round({own_bits('nj', 'n')} - {own_bits('n11', 'nl')} - {own_bits('n01', '(n - nl)')}, 6) + 0.0 AS bits FROM w WHERE l < j"""


def machine_values(machine: StateMachine) -> str:
    """CTE ``k`` (s, j, off, on_): whole micro-bits of absence and presence."""
    rows = []
    for s in range(machine.k):
        on, off = micro_bits(machine.if_absent[s]), micro_bits(1 - machine.if_absent[s])
        rows += [f"({s}, {j}, {off[j]}, {on[j]})" for j in range(machine.m)]
    return f"k(s, j, off, on_) AS (VALUES {', '.join(rows)})"


def path_cte(machine: StateMachine, ticks: str) -> str:
    """CTEs up to ``path`` (t, s): forward scores as columns, then pointers backwards. Ties fall to the lower state."""
    k, start, step = machine.k, machine.start_costs(), machine.step_costs()
    states = range(k)
    reach = {j: [f"d{i} + {step[i, j]}" for i in states] for j in states}
    best = {j: reach[j][0] if k == 1 else f"least({', '.join(reach[j])})" for j in states}
    came = {j: "CASE " + " ".join(f"WHEN {reach[j][i]} = {best[j]} THEN {i}" for i in states) + " END" for j in states}
    last = "CASE " + " ".join(f"WHEN d{i} = least({', '.join(f'd{x}' for x in states)}, d0) THEN {i}" for i in states) + " END"
    wide = ", ".join(f"sum(CASE WHEN s = {i} THEN c END) AS e{i}" for i in states)
    return f"""{ticks}, {machine_values(machine)}, base AS (
  SELECT s, sum(off) AS b FROM k GROUP BY s
), seen AS (
  SELECT t, unnest(present) AS j FROM ticks
), extra AS (
  SELECT seen.t, k.s, sum(on_ - off) AS x FROM seen JOIN k USING (j) GROUP BY 1, 2
), cost AS (
  SELECT ticks.t, base.s, CAST(b + coalesce(x, 0) AS BIGINT) AS c FROM ticks CROSS JOIN base LEFT JOIN extra ON extra.t = ticks.t AND extra.s = base.s
), em AS (
  SELECT t, {wide} FROM cost GROUP BY t
), fwd AS (
  SELECT CAST(1 AS BIGINT) AS t, {', '.join(f'CAST({start[i]} + e{i} AS BIGINT) AS d{i}, 0 AS p{i}' for i in states)} FROM em WHERE t = 1
  UNION ALL
  SELECT em.t, {', '.join(f'CAST({best[j]} + e{j} AS BIGINT), {came[j]}' for j in states)} FROM fwd JOIN em ON em.t = fwd.t + 1
), path AS (
  SELECT t, {last} AS s FROM fwd WHERE t = (SELECT max(t) FROM em)
  UNION ALL
  SELECT path.t - 1, CASE path.s {' '.join(f'WHEN {i} THEN fwd.p{i}' for i in states)} END FROM path JOIN fwd ON fwd.t = path.t WHERE path.t > 1
)"""


def decode_sql(machine: StateMachine) -> str:
    return f"WITH RECURSIVE {path_cte(machine, ticks_cte())} SELECT CAST(t AS BIGINT) AS t, CAST(s AS INTEGER) AS state FROM path"


SEGMENTS = """, l AS (
  SELECT t, s, CASE WHEN lag(s) OVER (ORDER BY t) = s THEN 0 ELSE 1 END AS fresh FROM path
), r AS (
  SELECT t, s, sum(fresh) OVER (ORDER BY t) AS no FROM l
), seg AS (
  SELECT no, min(t) AS start_t, max(t) AS end_t, count(*) AS len, any_value(s) AS state FROM r GROUP BY no
)"""


def after_decode(machine: StateMachine, tail: str) -> str:
    return f"WITH RECURSIVE {path_cte(machine, ticks_cte())}{tail}"


SEGMENTS_TAIL = SEGMENTS + " SELECT CAST(no AS BIGINT) AS seg_no, CAST(start_t AS BIGINT) AS start_t, CAST(end_t AS BIGINT) AS end_t, CAST(len AS BIGINT) AS len, CAST(state AS INTEGER) AS state FROM seg"
_MOVES = ", mv AS (SELECT x.s AS i, y.s AS j, count(*) AS n FROM path x JOIN path y ON y.t = x.t + 1 GROUP BY 1, 2), occ AS (SELECT s, count(*) AS n FROM path GROUP BY s)"
TRANSITIONS_TAIL = _MOVES + " SELECT CAST(i AS INTEGER) AS i, CAST(j AS INTEGER) AS j, CAST(n AS BIGINT) AS n FROM mv"
OCCUPANCY_TAIL = _MOVES + " SELECT CAST(mv.i AS INTEGER) AS i, CAST(mv.j AS INTEGER) AS j, round(mv.n::DOUBLE / occ.n, 9) AS p FROM mv JOIN occ ON occ.s = mv.i UNION ALL SELECT -1, CAST(s AS INTEGER), round(n::DOUBLE / (SELECT sum(n) FROM occ), 9) FROM occ"
EXACT_TAIL = _MOVES + " SELECT CAST(i AS INTEGER) AS i, CAST(j AS INTEGER) AS j, round(n::DOUBLE / sum(n) OVER (PARTITION BY i), 9) AS p FROM mv UNION ALL SELECT -1, CAST(s AS INTEGER), 1.0::DOUBLE FROM path WHERE t = 1"
DURATIONS_TAIL = SEGMENTS + " SELECT CAST(state AS INTEGER) AS state, CAST(count(*) AS BIGINT) AS n_segments, CAST(sum(len) AS BIGINT) AS n_ticks, CAST(min(len) AS BIGINT) AS min_len, CAST(max(len) AS BIGINT) AS max_len, quantile_cont(len::DOUBLE, 0.5) AS median_len FROM seg GROUP BY state"
_COUNTS = _MOVES + """, ob AS (
  SELECT occ.s, a.j, occ.n, count(z.j) AS n1 FROM occ CROSS JOIN a LEFT JOIN (SELECT path.s, seen.j FROM path JOIN seen USING (t)) z ON z.s = occ.s AND z.j = a.j GROUP BY 1, 2, 3
), tt AS (SELECT count(*) AS t, (SELECT count(*) FROM a) AS m, (SELECT count(*) FROM occ) AS k FROM path), led AS (
  SELECT 'events' AS component, sum(""" + own_bits("n1", "n") + """) AS bits FROM ob
  UNION ALL SELECT 'switches', coalesce((SELECT sum(-mv.n * log2(mv.n::DOUBLE / occ.n)) FROM mv JOIN occ ON occ.s = mv.i WHERE mv.i <> mv.j), 0) - (SELECT log2(occ.n::DOUBLE / tt.t) FROM path JOIN occ USING (s) CROSS JOIN tt WHERE path.t = 1)
  UNION ALL SELECT 'stays', coalesce((SELECT sum(-mv.n * log2(mv.n::DOUBLE / occ.n)) FROM mv JOIN occ ON occ.s = mv.i WHERE mv.i = mv.j), 0)
  UNION ALL SELECT 'model', k * m * log2(m) FROM tt
  UNION ALL SELECT 'dynamics', (k + k * k) * log2(k) FROM tt
)"""
LEDGER_TAIL = _COUNTS + " SELECT component, round(bits, 6) + 0.0 AS bits FROM led"
RATIO_TAIL = _COUNTS + " SELECT round((SELECT sum(bits) FROM led) / (t * m * log2(m)), 9) AS ratio, CAST(t AS BIGINT) AS ticks, CAST(k AS BIGINT) AS states FROM tt"
IDENTITY_TAIL = _COUNTS + """, pr AS (
  SELECT path.t, ob.s, ob.j, ob.n1::DOUBLE / ob.n AS p, CASE WHEN seen.j IS NULL THEN 0 ELSE 1 END AS x FROM path JOIN ob USING (s) LEFT JOIN seen ON seen.t = path.t AND seen.j = ob.j
) SELECT round((SELECT sum(bits) FROM led WHERE component IN ('events', 'switches', 'stays')), 4) AS bits,
  round((SELECT sum(-log2(CASE WHEN x = 1 THEN p ELSE 1 - p END)) FROM pr)
        + (SELECT sum(-log2(q.n::DOUBLE / occ.n)) FROM path a1 JOIN path b1 ON b1.t = a1.t + 1 JOIN mv q ON q.i = a1.s AND q.j = b1.s JOIN occ ON occ.s = a1.s)
        - (SELECT log2(occ.n::DOUBLE / tt.t) FROM path JOIN occ USING (s) CROSS JOIN tt WHERE path.t = 1), 4) AS minus_log2p"""
TOPK_TAIL = _COUNTS + " SELECT CAST(s AS INTEGER) AS state, CAST(j AS INTEGER) AS event_idx, CAST(n1 AS BIGINT) AS n_present, CAST(r AS INTEGER) AS place FROM (SELECT s, j, n1, row_number() OVER (PARTITION BY s ORDER BY n1 DESC, j) AS r FROM ob) WHERE r <= 2"
ROLLUP_TAIL = _COUNTS + f" SELECT CAST(coalesce(s, -1) AS INTEGER) AS state, CAST(coalesce(j, -1) AS INTEGER) AS event_idx, round(sum({own_bits('n1', 'n')}), 6) + 0.0 AS bits FROM ob GROUP BY ROLLUP (s, j)"
PROFILE_TAIL = _COUNTS + " SELECT CAST(s AS INTEGER) AS state, CAST(j AS INTEGER) AS event_idx, CAST(n AS BIGINT) AS n_ticks, round(n1::DOUBLE / n, 9) AS p FROM ob"
AS_OF_TAIL = SEGMENTS + ", ev AS (SELECT event_id, epoch_us(ts) // 3600000000 - (SELECT min(bin) FROM g) + 1 AS t FROM events) SELECT CAST(event_id AS BIGINT) AS event_id, CAST(seg.state AS INTEGER) AS state FROM ev ASOF JOIN seg ON ev.t >= seg.start_t"
SLIDING = "SELECT CAST(w AS BIGINT) AS start_us, CAST(count(*) AS BIGINT) AS n FROM (SELECT (epoch_us(ts) // 600000000 - unnest(generate_series(0, 5))) * 600000000 AS w FROM events) GROUP BY w"
SESSIONS = """WITH g AS (SELECT user_id, epoch_us(ts) AS u, lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events), s AS (
  SELECT user_id, u, sum(CASE WHEN b IS NULL OR u - b >= 21600000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY u ROWS UNBOUNDED PRECEDING) AS no FROM g
) SELECT CAST(user_id AS BIGINT) AS seq_id, CAST(min(u) AS BIGINT) AS start_us, CAST(count(*) AS BIGINT) AS n_events FROM s GROUP BY user_id, no"""
UNKNOWN = "SELECT event_type AS event, CAST(count(*) AS BIGINT) AS n FROM events WHERE event_type NOT IN (SELECT event_type FROM (SELECT DISTINCT event_type FROM events ORDER BY 1 LIMIT 3)) GROUP BY 1"
SET_OPS = """WITH h AS (SELECT DISTINCT epoch_us(ts) // 3600000000 AS b FROM events WHERE event_type = (SELECT min(event_type) FROM events)),
k AS (SELECT DISTINCT epoch_us(ts) // 3600000000 AS b FROM events WHERE event_type = (SELECT max(event_type) FROM events))
SELECT 'both' AS part, CAST(count(*) AS BIGINT) AS n FROM (SELECT b FROM h INTERSECT SELECT b FROM k) UNION ALL
SELECT 'first_only', CAST(count(*) AS BIGINT) FROM (SELECT b FROM h EXCEPT SELECT b FROM k) UNION ALL
SELECT 'either', CAST(count(*) AS BIGINT) FROM (SELECT b FROM h UNION SELECT b FROM k)"""
UNIT = f"WITH {ticks_cte()} SELECT CAST(count(*) AS BIGINT) AS ticks, round(count(*) * (SELECT count(*) * log2(count(*)) FROM a), 6) AS bits, round(count(*) * ((SELECT count(*) * log2(count(*)) FROM a) + log2(count(*))), 6) AS taxed_bits FROM ticks"
EPISODES = f"""WITH {ticks_cte(mode='compact', width=SECOND)}, e AS (SELECT t, unnest(present) AS j FROM ticks)
SELECT CAST(x.j AS INTEGER) AS a, CAST(y.j AS INTEGER) AS b, CAST(count(*) AS BIGINT) AS n FROM e x JOIN e y ON y.t > x.t AND y.t <= x.t + 5 GROUP BY 1, 2"""


def observation_sql(machine: StateMachine) -> str:
    return f"""WITH {ticks_cte()}, {machine_values(machine)}, d AS (SELECT DISTINCT present FROM ticks), base AS (SELECT s, sum(off) AS b FROM k GROUP BY s), x AS (
  SELECT present, unnest(present) AS j FROM d
) SELECT array_to_string(d.present, ',') AS present, CAST(base.s AS INTEGER) AS state, CAST(any_value(base.b) + coalesce(sum(k.on_ - k.off), 0) AS BIGINT) AS micro_bits
FROM d CROSS JOIN base LEFT JOIN x ON x.present = d.present LEFT JOIN k ON k.j = x.j AND k.s = base.s GROUP BY d.present, base.s"""


def _micro(p: str) -> str:
    return f"CASE WHEN coalesce({p}, 0) <= 0 THEN {NEVER} ELSE CAST(round(-log2({p}) * 1000000) AS BIGINT) END"


def learn_sql(machine: StateMachine, rounds: int) -> str:
    """Unrolled rounds of learning: decode, count, fit, with the machine in tables instead of numbers."""
    states, start, step = range(machine.k), machine.start_costs(), machine.step_costs()
    names = [f"s{i}" for i in states] + [f"a{i}{j}" for i in states for j in states]
    first = [str(start[i]) for i in states] + [str(step[i, j]) for i in states for j in states]
    out = f"""{ticks_cte()}, seen AS (
  SELECT t, unnest(present) AS j FROM ticks
), {machine_values(machine).replace('k(s', 'k0(s', 1)}, mc0({', '.join(names)}) AS (VALUES ({', '.join(first)}))"""
    capped = lambda x: f"least({x}, {NEVER})"
    for r in range(rounds):
        reach = {j: [f"d{i} + a{i}{j}" for i in states] for j in states}
        best = {j: f"least({', '.join(reach[j])})" for j in states}
        came = {j: "CASE " + " ".join(f"WHEN {x} = {best[j]} THEN {i}" for i, x in enumerate(reach[j])) + " END" for j in states}
        last = "CASE " + " ".join(f"WHEN d{i} = least({', '.join(f'd{x}' for x in states)}) THEN {i}" for i in states) + " END"
        wide = ", ".join(f"max(CASE WHEN s = {i} THEN c END) AS e{i}" for i in states)
        pick = lambda i, j, r=r: f"(SELECT max(mv.n::DOUBLE / occ.n) FROM mv{r} mv JOIN occ{r} occ ON occ.s = mv.i WHERE mv.i = {i} AND mv.j = {j})"
        share = lambda i, r=r: f"(SELECT max(n::DOUBLE / (SELECT sum(n) FROM occ{r})) FROM occ{r} WHERE s = {i})"
        out += f""", base{r} AS (
  SELECT s, sum(off) AS b FROM k{r} GROUP BY s
), extra{r} AS (
  SELECT seen.t, k.s, sum(on_ - off) AS x FROM seen JOIN k{r} k USING (j) GROUP BY 1, 2
), em{r} AS (
  SELECT t, {wide} FROM (SELECT ticks.t, b.s, CAST({capped('b.b + coalesce(x.x, 0)')} AS BIGINT) AS c FROM ticks CROSS JOIN base{r} b LEFT JOIN extra{r} x ON x.t = ticks.t AND x.s = b.s) GROUP BY t
), fwd{r} AS (
  SELECT CAST(1 AS BIGINT) AS t, {', '.join(f"CAST({capped(f's{i} + e{i}')} AS BIGINT) AS d{i}, 0 AS p{i}" for i in states)} FROM em{r} CROSS JOIN mc{r} WHERE t = 1
  UNION ALL
  SELECT em.t, {', '.join(f"CAST({capped(f'{best[j]} + e{j}')} AS BIGINT), {came[j]}" for j in states)} FROM fwd{r} f JOIN em{r} em ON em.t = f.t + 1 CROSS JOIN mc{r}
), path{r} AS (
  SELECT t, {last} AS s FROM fwd{r} WHERE t = (SELECT max(t) FROM em{r})
  UNION ALL
  SELECT p.t - 1, CASE p.s {' '.join(f'WHEN {i} THEN f.p{i}' for i in states)} END FROM path{r} p JOIN fwd{r} f ON f.t = p.t WHERE p.t > 1
), occ{r} AS (
  SELECT s, count(*) AS n FROM path{r} GROUP BY s
), mv{r} AS (
  SELECT x.s AS i, y.s AS j, count(*) AS n FROM path{r} x JOIN path{r} y ON y.t = x.t + 1 GROUP BY 1, 2
), ob{r} AS (
  SELECT o.s, a.j, o.n, count(z.j) AS n1 FROM occ{r} o CROSS JOIN a LEFT JOIN (SELECT p.s, seen.j FROM path{r} p JOIN seen USING (t)) z ON z.s = o.s AND z.j = a.j GROUP BY 1, 2, 3
), k{r + 1} AS (
  SELECT s, j, {_micro('(n - n1)::DOUBLE / n')} AS off, {_micro('n1::DOUBLE / n')} AS on_ FROM ob{r}
), mc{r + 1} AS (
  SELECT {', '.join([f'{_micro(share(i))} AS s{i}' for i in states] + [f'{_micro(pick(i, j))} AS a{i}{j}' for i in states for j in states])}
)"""
    return f"WITH RECURSIVE {out} SELECT CAST(s AS INTEGER) AS state, CAST(j AS INTEGER) AS event_idx, CAST(n AS BIGINT) AS n_ticks, CAST(n1 AS BIGINT) AS n_present FROM ob{rounds - 1}"


HALF_DAYS_TAIL = " SELECT CAST(((t - 1) % 24) // 12 AS BIGINT) AS truth, CAST(s AS INTEGER) AS state, CAST(count(*) AS BIGINT) AS n FROM path GROUP BY 1, 2"
ASSIGN_TAIL = " SELECT CAST(day AS BIGINT) AS day, CAST(cluster AS BIGINT) AS cluster FROM near"
POOLED_TAIL = " SELECT CAST(cluster AS BIGINT) AS cluster, CAST(j AS INTEGER) AS event_idx, round(sum(n1)::DOUBLE / sum(n), 9) AS p FROM near JOIN c USING (day) GROUP BY cluster, j"
ROOT_GAINS = f"""WITH {PAIRS}, e AS (
  SELECT l, j, round(0.0 - {own_bits('n11', 'nl')} - {own_bits('n01', '(n - nl)')}, 6) AS w FROM w
), r AS (
  SELECT j, round(0.0 - {own_bits('ones', 'n')}, 6) AS w FROM o CROSS JOIN n
) SELECT CAST(r.j AS INTEGER) AS candidate, round(r.w + d.w - (SELECT w FROM r WHERE j = 0) - u.w, 4) + 0.0 AS gain
FROM r JOIN e u ON u.j = r.j AND u.l = r.j - 1 JOIN e d ON d.l = r.j AND d.j = 0"""


def assign_sql(seeds: tuple[int, ...]) -> str:
    """CTEs up to ``near`` (day, cluster): the seed day whose model is least divergent."""
    return f"""WITH {DAYS}, m AS (
  SELECT day, j, {_CLAMPED.format('n1::DOUBLE / n')} AS p FROM c
), v AS (
  SELECT x.day, y.day AS seed, round(sum((x.p - y.p) * (log2(x.p) - log2(y.p))), 9) AS away FROM m x JOIN m y ON x.j = y.j WHERE y.day IN ({', '.join(map(str, seeds))}) GROUP BY 1, 2
), near AS (
  SELECT day, seed AS cluster FROM (SELECT *, row_number() OVER (PARTITION BY day ORDER BY away, seed) AS k FROM v) WHERE k = 1
)"""


def text_cte(words: list[str]) -> str:
    """CTEs up to ``ticks`` (t, present) of text lines, numbered by document and line from the first to the last that has a stop word."""
    listed = ", ".join(f"('{w}', {k})" for k, w in enumerate(words))
    return f"""a(word, j) AS (VALUES {listed}), d AS (
  SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents
), l AS (
  SELECT doc_id, unnest(ls) AS line, unnest(generate_series(1, len(ls))) AS k FROM d
), n AS (
  SELECT row_number() OVER (ORDER BY doc_id, k) AS bin, line FROM l
), w AS (
  SELECT DISTINCT bin, j FROM (SELECT bin, unnest(regexp_split_to_array(lower(line), '[^\\p{{L}}]+')) AS word FROM n) JOIN a USING (word)
), g AS (
  SELECT bin, list_sort(list(j)) AS present FROM w GROUP BY bin
), z AS (
  SELECT unnest(generate_series((SELECT min(bin) FROM g), (SELECT max(bin) FROM g))) AS bin
), ticks AS (
  SELECT CAST(z.bin - (SELECT min(bin) FROM g) + 1 AS BIGINT) AS t, coalesce(present, []) AS present FROM z LEFT JOIN g USING (bin)
)"""


def text_sql(words: list[str]) -> str:
    return f"WITH {text_cte(words)} SELECT t, array_to_string(present, ',') AS present, CAST(len(present) AS BIGINT) AS n_types FROM ticks"


def decode_text_sql(machine: StateMachine, words: list[str]) -> str:
    return f"WITH RECURSIVE {path_cte(machine, text_cte(words))} SELECT CAST(t AS BIGINT) AS t, CAST(s AS INTEGER) AS state FROM path"


TREE_BITS_DAYS = f"""WITH {DAYS}, y AS (
  SELECT (t - 1) // 24 AS day, t, unnest(present) AS j FROM ticks
), b AS (
  SELECT x.day, z.j, count(*) AS n11 FROM y x JOIN y z ON z.t = x.t AND z.j = x.j + 1 GROUP BY 1, 2
), e AS (
  SELECT v.day, v.n, u.n1 AS nl, v.n1 AS nj, coalesce(b.n11, 0) AS n11 FROM c u JOIN c v ON v.day = u.day AND v.j = u.j + 1 LEFT JOIN b ON b.day = v.day AND b.j = v.j
), s AS (
  SELECT day, {own_bits('n1', 'n')} AS bits FROM c WHERE j = 0
  UNION ALL SELECT day, {own_bits('n11', 'nl')} + {own_bits('(nj - n11)', '(n - nl)')} FROM e
) SELECT CAST(day AS BIGINT) AS day, round(sum(bits), 6) + 0.0 AS bits FROM s GROUP BY day"""


def bottom_up_sql(days: int, left: int, m: int) -> str:
    """Days merged one pair at a time: a table per step."""
    cell = range(1, m + 1)
    penalty = " + ".join(f"{own_bits(f'(xs[{k}] + xs2[{k}])', '(n + n2)')} - {own_bits(f'xs[{k}]', 'n')} - {own_bits(f'xs2[{k}]', 'n2')}" for k in cell)
    united = ", ".join(f"xs[{k}] + xs2[{k}]" for k in cell)
    out = f"WITH {DAYS}, s0 AS MATERIALIZED (SELECT day * 24 + 1 AS start_t, n, list(n1 ORDER BY j) AS xs FROM c GROUP BY day, n)"
    for r in range(days - left):
        out += f""", q{r} AS MATERIALIZED (
  SELECT *, lead(n) OVER w AS n2, lead(xs) OVER w AS xs2, lead(start_t) OVER w AS next_t FROM s{r} WINDOW w AS (ORDER BY start_t)
), z{r} AS MATERIALIZED (
  SELECT start_t AS kept_t, next_t AS gone_t FROM q{r} WHERE n2 IS NOT NULL ORDER BY round({penalty}, 6), start_t LIMIT 1
), s{r + 1} AS MATERIALIZED (
  SELECT start_t, CASE WHEN start_t = kept_t THEN n + n2 ELSE n END AS n, CASE WHEN start_t = kept_t THEN [{united}] ELSE xs END AS xs FROM q{r} CROSS JOIN z{r} WHERE start_t <> gone_t
)"""
    return out + f" SELECT CAST(start_t AS BIGINT) AS start_t, CAST(n AS BIGINT) AS len FROM s{days - left}"


def best_tree_sql() -> str:
    """All trees over five types with root 0, by the parents of the others."""

    def above(x: str) -> str:
        return f"(CASE {x} WHEN 1 THEN p1 WHEN 2 THEN p2 WHEN 3 THEN p3 WHEN 4 THEN p4 ELSE 0 END)"

    ends = " AND ".join(f"{above(above(above(f'p{j}')))} = 0" for j in range(1, 5))
    return f"""WITH {PAIRS}, e AS (
  SELECT l, j, 0.0 - {own_bits('n11', 'nl')} - {own_bits('n01', '(n - nl)')} AS w FROM w
), t AS (
  SELECT a1.l AS p1, a2.l AS p2, a3.l AS p3, a4.l AS p4, a1.w + a2.w + a3.w + a4.w - (SELECT {own_bits('ones', 'n')} FROM o CROSS JOIN n WHERE j = 0) AS total
  FROM e a1 CROSS JOIN e a2 CROSS JOIN e a3 CROSS JOIN e a4 WHERE a1.j = 1 AND a2.j = 2 AND a3.j = 3 AND a4.j = 4
), best AS (
  SELECT * FROM t WHERE {ends} ORDER BY total DESC LIMIT 1
) SELECT CAST(unnest([0, 1, 2, 3, 4]) AS INTEGER) AS child, CAST(unnest([-1, p1, p2, p3, p4]) AS INTEGER) AS parent, round(total, 4) AS log2_weight FROM best"""


def forest_sql(machine: StateMachine) -> str:
    """Micro-bits of the observations under a machine of trees: one price per state, type, parent's and own presence."""
    rows = []
    for s in range(machine.k):
        for up, p in ((0, machine.if_absent[s]), (1, machine.if_present[s])):
            for x, q in ((0, 1 - p), (1, p)):
                rows += [f"({s}, {j}, {machine.parent[s, j]}, {up}, {x}, {c})" for j, c in enumerate(micro_bits(q))]
    return f"""WITH {ticks_cte()}, price(s, j, p, up, x, c) AS (VALUES {', '.join(rows)}), d AS (
  SELECT DISTINCT present FROM ticks
), o AS (
  SELECT present, a.j, CASE WHEN list_contains(present, a.j) THEN 1 ELSE 0 END AS x FROM d CROSS JOIN a
) SELECT array_to_string(o.present, ',') AS present, CAST(q.s AS INTEGER) AS state, CAST(sum(q.c) AS BIGINT) AS micro_bits
FROM o JOIN price q ON q.j = o.j AND q.x = o.x AND q.up = CASE WHEN q.p >= 0 AND list_contains(o.present, q.p) THEN 1 ELSE 0 END GROUP BY o.present, q.s"""


def hashed_sql(k: int, seed: int) -> str:
    return f"""WITH {ticks_cte()}, seen AS (
  SELECT unnest(present) AS j FROM ticks
), o AS (
  SELECT a.j, count(seen.j) AS n FROM a LEFT JOIN seen USING (j) GROUP BY 1
)
SELECT CAST(s AS INTEGER) AS state, CAST(j AS INTEGER) AS event_idx,
  round(0.05::DOUBLE + 0.9::DOUBLE * (((({seed} * 1009 + s * 9176 + j * 131 + 7) % {PRIME}) * 48271 % {PRIME}) * 48271 % {PRIME})::DOUBLE / {PRIME}, 9) AS p, CAST(n AS BIGINT) AS n_present
FROM (SELECT unnest(generate_series(0, {k - 1})) AS s) CROSS JOIN o"""


CLUSTER_DYNAMICS_TAIL = """, pt AS (
  SELECT t, near.cluster AS s FROM ticks JOIN near ON near.day = (t - 1) // 24
), mv AS (
  SELECT x.s AS i, y.s AS j, count(*) AS n FROM pt x JOIN pt y ON y.t = x.t + 1 GROUP BY 1, 2
), oc AS (
  SELECT s, count(*) AS n FROM pt GROUP BY s
), ms AS (
  SELECT x.cluster AS i, y.cluster AS j, count(*) AS n FROM near x JOIN near y ON y.day = x.day + 1 GROUP BY 1, 2
) SELECT 'per_tick' AS counted, CAST(mv.i AS BIGINT) AS i, CAST(mv.j AS BIGINT) AS j, round(mv.n::DOUBLE / oc.n, 9) AS p FROM mv JOIN oc ON oc.s = mv.i
UNION ALL SELECT 'per_segment', CAST(i AS BIGINT), CAST(j AS BIGINT), round(n::DOUBLE / sum(n) OVER (PARTITION BY i), 9) FROM ms"""


def _charged(n: str, p: str) -> str:
    return f"(CASE WHEN {n} = 0 THEN 0 ELSE -{n} * log2({p}) END)"


def interval_tail(k: int) -> str:
    """Model and data bits of each day under three coders, from the clusters of :func:`assign_sql`."""
    own = f"{_charged('c.n1', '(g.n1::DOUBLE / g.n)')} + {_charged('(c.n - c.n1)', '((g.n - g.n1)::DOUBLE / g.n)')}"
    edge = (
        f"{_charged('e.n11', '(g.n11::DOUBLE / g.nl)')} + {_charged('(e.nl - e.n11)', '((g.nl - g.n11)::DOUBLE / g.nl)')} + "
        f"{_charged('(e.nj - e.n11)', '((g.nj - g.n11)::DOUBLE / (g.n - g.nl))')} + {_charged('(e.n - e.nl - e.nj + e.n11)', '((g.n - g.nl - g.nj + g.n11)::DOUBLE / (g.n - g.nl))')}"
    )
    return f""", y AS (
  SELECT (t - 1) // 24 AS day, t, unnest(present) AS j FROM ticks
), b AS (
  SELECT x.day, z.j, count(*) AS n11 FROM y x JOIN y z ON z.t = x.t AND z.j = x.j + 1 GROUP BY 1, 2
), e AS (
  SELECT v.day, v.j, v.n, u.n1 AS nl, v.n1 AS nj, coalesce(b.n11, 0) AS n11 FROM c u JOIN c v ON v.day = u.day AND v.j = u.j + 1 LEFT JOIN b ON b.day = v.day AND b.j = v.j
), g1 AS (
  SELECT cluster, j, sum(n) AS n, sum(n1) AS n1 FROM c JOIN near USING (day) GROUP BY 1, 2
), g2 AS (
  SELECT cluster, j, sum(n) AS n, sum(nl) AS nl, sum(nj) AS nj, sum(n11) AS n11 FROM e JOIN near USING (day) GROUP BY 1, 2
), mm AS (
  SELECT count(*) AS m FROM a
), u AS (
  SELECT day, cluster, day = min(day) OVER (PARTITION BY cluster) AS first FROM near
), data AS (
  SELECT day, 'local' AS coder, {own_bits('n1', 'n')} AS bits FROM c
  UNION ALL SELECT c.day, 'shared_independent', {own} FROM c JOIN near USING (day) JOIN g1 g ON g.cluster = near.cluster AND g.j = c.j
  UNION ALL SELECT c.day, 'shared_tree', {own} FROM c JOIN near USING (day) JOIN g1 g ON g.cluster = near.cluster AND g.j = c.j WHERE c.j = 0
  UNION ALL SELECT e.day, 'shared_tree', {edge} FROM e JOIN near USING (day) JOIN g2 g ON g.cluster = near.cluster AND g.j = e.j
) SELECT CAST(data.day AS BIGINT) AS "interval", coder,
  round(CASE WHEN coder = 'local' OR (first AND coder = 'shared_independent') THEN m * log2(m) WHEN first THEN (3 * m - 1) * log2(m) ELSE log2({k}) END, 6) AS model_bits,
  round(sum(bits), 6) + 0.0 AS data_bits FROM data JOIN u USING (day) CROSS JOIN mm GROUP BY data.day, coder, first, m"""


def piecewise_dp_sql(most: int) -> str:
    """Least bits up to each day, a table per day."""
    out = f"""WITH {DAYS}, md AS (
  SELECT j, quantile_cont(n1, 0.5) AS q FROM c GROUP BY j
), above AS (
  SELECT day + 1 AS d, j, CASE WHEN n1 > q THEN 1 ELSE 0 END AS v FROM c JOIN md USING (j)
), tt AS (
  SELECT max(d) AS t FROM above
), pre AS (
  SELECT d, j, sum(v) OVER (PARTITION BY j ORDER BY d) AS s FROM above UNION ALL SELECT 0, j, 0 FROM a
), k AS MATERIALIZED (
  SELECT u.d AS i, v.d AS e, (SELECT log2(t) FROM tt) + sum({own_bits('(v.s - u.s)', '(v.d - u.d)')}) AS cost FROM pre u JOIN pre v ON u.j = v.j AND u.d < v.d GROUP BY 1, 2
), b0 AS MATERIALIZED (SELECT 0 AS d, 0.0::DOUBLE AS v)"""
    for e in range(1, most + 1):
        before = " UNION ALL ".join(f"SELECT d, v FROM b{i}" for i in range(e))
        out += f", b{e} AS MATERIALIZED (SELECT {e} AS d, min(p.v + k.cost) AS v FROM ({before}) p JOIN k ON k.i = p.d AND k.e = {e})"
    every = " UNION ALL ".join(f"SELECT d, v FROM b{i}" for i in range(1, most + 1))
    return out + f" SELECT CAST(t AS BIGINT) AS ticks, round(v, 4) AS bits FROM tt JOIN ({every}) z ON z.d = tt.t"


PIECEWISE_GROUPS = f"""WITH {PAIRS}, o2 AS (
  SELECT row_number() OVER (ORDER BY ones, j) AS k, ones, n FROM o CROSS JOIN n
), cut AS (
  SELECT b, ones, n, sum(CASE WHEN k > 1 AND (b // (2 ** (k - 2))::BIGINT) % 2 = 1 THEN 1 ELSE 0 END) OVER (PARTITION BY b ORDER BY k) AS gno
  FROM (SELECT unnest(generate_series(0, (SELECT (2 ** (count(*) - 1))::BIGINT - 1 FROM o))) AS b) CROSS JOIN o2
), h AS (
  SELECT b, gno, sum(ones) AS n1, sum(n) AS nn FROM cut GROUP BY 1, 2
), f AS (
  SELECT b, sum({own_bits('n1', 'nn')} + 2 * (SELECT log2(count(*)) FROM o)) AS bits FROM h GROUP BY b
) SELECT CAST((SELECT n FROM n) AS BIGINT) AS ticks, round(min(bits), 4) AS bits FROM f"""


def replay_sql(machine: StateMachine) -> str:
    """The planted log by arithmetic on event ids, decoded with the planted machine."""
    rates = ", ".join(f"({s}, {j}, {round(float(p) * 1000)})" for s, row in enumerate(machine.if_absent) for j, p in enumerate(row))
    head = f"""rates(s, j, p) AS (VALUES {rates}), planted AS (
  SELECT e, ((e // {STRETCH} + 1) * 48271 % {PRIME}) * 69621 % {PRIME} % 3 AS s FROM (SELECT DISTINCT event_id % {PRIME} AS e FROM events)
), """
    return f"""WITH RECURSIVE {head}{path_cte(machine, ticks_cte('replay', 1))} SELECT CAST(planted.s AS BIGINT) AS truth, CAST(path.s AS INTEGER) AS state, CAST(count(*) AS BIGINT) AS n
FROM path JOIN planted ON planted.e = path.t + (SELECT min(bin) FROM g) - 1 GROUP BY 1, 2"""


CUBE_TAIL = _COUNTS + " SELECT CAST(coalesce(s, -1) AS INTEGER) AS state, CAST(coalesce(j, -1) AS INTEGER) AS event_idx, CAST(sum(n1) AS BIGINT) AS n, CAST(grouping(s, j) AS INTEGER) AS level FROM ob GROUP BY CUBE (s, j)"
GROUPING_SETS = "SELECT coalesce(event_type, '') AS event, CAST(coalesce(h, -1) AS INTEGER) AS h, CAST(count(*) AS BIGINT) AS n FROM (SELECT event_type, hour(ts) AS h FROM events) GROUP BY GROUPING SETS ((event_type), (h), ())"
_HOURS = "WITH a AS (SELECT event_type, dense_rank() OVER (ORDER BY event_type) - 1 AS j FROM (SELECT DISTINCT event_type FROM events)), x AS (SELECT CAST(hour(ts) AS INTEGER) AS h, j FROM events JOIN a USING (event_type))"
TYPE_HOURS = _HOURS + " SELECT h, " + ", ".join(f"CAST(count(*) FILTER (WHERE j = {j}) AS BIGINT) AS t{j}" for j in range(5)) + " FROM x GROUP BY h"
UNPIVOTED_HOURS = _HOURS + " SELECT h, 't' || k.j AS type, CAST(count(x.j) AS BIGINT) AS n FROM (SELECT DISTINCT h FROM x) CROSS JOIN (SELECT j FROM a) k LEFT JOIN x USING (h, j) GROUP BY h, k.j"
VALUE_QUANTILES = """SELECT event_type AS event, round(quantile_cont(value, 0.5), 6) AS median, CAST(count(DISTINCT user_id) AS BIGINT) AS users, round(stddev_samp(value), 6) AS spread,
  CAST(arg_max(event_id, {'v': value, 'e': event_id}) AS BIGINT) AS top FROM events GROUP BY 1"""
