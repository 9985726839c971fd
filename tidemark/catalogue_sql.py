"""SQL (DuckDB) pieces for the catalogue's oracles, independent of the Spark code."""

from __future__ import annotations

SEED = "1"


def uniform(*keys: str, numbers: tuple[str, ...] = ()) -> str:
    """Names of columns as they are; words in lower case that are no column are quoted by `_key`."""
    parts = ", ".join(_key(k) for k in keys)
    return f"((CAST(('0x' || substr(md5(concat_ws('|', '{SEED}', {parts})), 1, 13)) AS BIGINT)::DOUBLE + 0.5::DOUBLE) / 4503599627370496.0::DOUBLE)"


_COLUMNS = {"id", "lo", "hi", "bin", "c", "query_id", "qty", "disc", "flag", "status"}


def _key(k: str) -> str:
    return k if k in _COLUMNS else f"'{k}'"


def laplace(scale: str, *keys: str, numbers: tuple[str, ...] = ()) -> str:
    u = uniform(*keys)
    return f"(-{scale} * sign({u} - 0.5::DOUBLE) * ln(1 - 2 * abs({u} - 0.5::DOUBLE)))"


def rounded(x: str) -> str:
    return f"CAST(floor({x} + 0.5::DOUBLE) AS BIGINT)"


def enc_events(n: int = 500) -> str:
    return f"enc AS (SELECT event_id AS id, event_id // {n} + 1 AS c, CAST(least(39, greatest(0, floor(value / 12.5::DOUBLE))) AS INTEGER) AS bin FROM events WHERE value IS NOT NULL)"


def leaf(enc: str, m: int = 40) -> str:
    return f"enc AS ({enc}), " + _leaf(m)


def _leaf(m: int = 40) -> str:
    return f"""upd AS (SELECT max(c) AS k FROM enc), bins AS (SELECT CAST(range AS INTEGER) AS bin FROM range({m})),
leaf AS (SELECT u.c, b.bin, count(e.c) AS cnt FROM (SELECT unnest(range(1, k + 1)) AS c FROM upd) u CROSS JOIN bins b LEFT JOIN enc e ON e.c = u.c AND e.bin = b.bin GROUP BY u.c, b.bin)"""


def leaf_events(n: int = 500) -> str:
    return enc_events(n) + ", " + _leaf()


def leaf_lines() -> str:
    order = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice"
    return leaf(f"SELECT (row_number() OVER (ORDER BY {order}) - 1) // 1000 + 1 AS c, CAST(least(39, greatest(0, floor(l_extendedprice / 2625.0::DOUBLE))) AS INTEGER) AS bin FROM lineitem")


def nodes(leaf_sql: str, leaf_only: bool = False, b: int = 2) -> str:
    top = 2 if leaf_only else 12
    return f"""{leaf_sql}, lv AS (SELECT CAST(range AS INTEGER) AS level, CAST(pow({b}, range - 1) AS BIGINT) AS size FROM range(1, {top})),
node AS (SELECT hi - size + 1 AS lo, hi, level, bin, CAST(sum(cnt) AS BIGINT) AS true_cnt FROM (SELECT leaf.bin, leaf.cnt, lv.level, lv.size, ((leaf.c + lv.size - 1) // lv.size) * lv.size AS hi FROM leaf, lv) WHERE hi <= (SELECT k FROM upd) GROUP BY lo, hi, level, bin, size)"""


def noisy(leaf_sql: str, scale, leaf_only: bool = False, servers: tuple[str, ...] = ("joint",), b: int = 2) -> str:
    noise = " + ".join(laplace(f"{scale}::DOUBLE", "syn", "lo", "hi", "bin", s) for s in servers)
    return nodes(leaf_sql, leaf_only, b) + f", noisy AS (SELECT *, true_cnt + noise AS noisy FROM (SELECT *, {rounded(noise)} AS noise FROM node))"


def synopsis(leaf_sql: str, scale, leaf: bool = False, servers: tuple[str, ...] = ("joint",)) -> str:
    return synopsis_b(leaf_sql, scale, 2, leaf, servers)


def synopsis_b(leaf_sql: str, scale, b: int, leaf_only: bool = False, servers: tuple[str, ...] = ("joint",)) -> str:
    root = "true" if leaf_only else f"rh % (rs * {b}) <> 0"
    return noisy(leaf_sql, scale, leaf_only, servers, b) + f""", up AS (
  SELECT n.*, lv.level AS rl, lv.size AS rs, ((n.hi + lv.size - 1) // lv.size) * lv.size AS rh, CAST(pow({b}, n.level - 1) AS BIGINT) * {b - 1} AS weight FROM noisy n JOIN lv ON lv.level >= n.level
), synopsis AS (
  SELECT *, CAST(floor((2 * num + den) / (2.0::DOUBLE * den)) AS BIGINT) AS est FROM (
    SELECT rh - rs + 1 AS lo, rh AS hi, rl AS level, bin, CAST(sum(true_cnt) FILTER (WHERE level = rl) AS BIGINT) AS true_cnt, CAST(sum(weight * noisy) AS BIGINT) AS num, CAST(rs * {b} - 1 AS BIGINT) AS den
    FROM up WHERE rh <= (SELECT k FROM upd) AND {root} GROUP BY rh, rs, rl, bin))"""


def prefix(leaf_sql: str, scale: float) -> str:
    return nodes(leaf_sql) + f""", p AS (SELECT *, CAST(sum(true_cnt) OVER (PARTITION BY lo, hi ORDER BY bin) AS BIGINT) + {rounded(laplace(f"{scale * 40}::DOUBLE", "prefix", "lo", "hi", "bin", "joint"))} AS upto FROM node),
prefixed AS (SELECT lo, hi, level, bin, true_cnt, upto - coalesce(lag(upto) OVER (PARTITION BY lo, hi ORDER BY bin), 0) AS noisy FROM p)"""


def view(leaf_sql: str, scale, leaf: bool = False) -> str:
    ends = "9223372036854775807" if leaf else "((s.hi + CAST(pow(2, s.level) AS BIGINT) - 1) // CAST(pow(2, s.level) AS BIGINT)) * CAST(pow(2, s.level) AS BIGINT)"
    return synopsis(leaf_sql, scale, leaf) + f""", sums AS (
  SELECT u.c, s.bin, CAST(sum(s.est) AS BIGINT) AS est, CAST(sum(s.true_cnt) AS BIGINT) AS true_cnt FROM (SELECT unnest(range(1, k + 1)) AS c FROM upd) u JOIN synopsis s ON s.hi <= u.c AND {ends} > u.c GROUP BY u.c, s.bin
), view AS (SELECT *, CAST(sum(est) OVER (PARTITION BY c ORDER BY bin) AS BIGINT) AS upto, CAST(sum(true_cnt) OVER (PARTITION BY c ORDER BY bin) AS BIGINT) AS true_upto FROM sums)"""


def points() -> str:
    return "points AS (SELECT range AS query_id, CAST(range AS INTEGER) AS bin_lo, CAST(range AS INTEGER) AS bin_hi FROM range(40))"


def ranges() -> str:
    return """ranges AS (SELECT * FROM (SELECT row_number() OVER (ORDER BY md5(concat_ws('|', a.range, b.range))) - 1 AS query_id, CAST(a.range AS INTEGER) AS bin_lo, CAST(b.range AS INTEGER) AS bin_hi FROM range(40) a, range(40) b WHERE a.range <= b.range) WHERE query_id < 800)"""


def _workload(name: str) -> str:
    return points() if name == "points" else ranges()


def answers(name: str) -> str:
    return f""", {_workload(name)}, answers AS (SELECT h.c, q.query_id, h.upto - (l.upto - l.est) AS answer, h.true_upto - (l.true_upto - l.true_cnt) AS exact FROM {name} q JOIN view h ON h.bin = q.bin_hi JOIN view l ON l.c = h.c AND l.bin = q.bin_lo)"""


def exact(leaf_sql: str) -> str:
    return leaf_sql + ", run AS (SELECT c, bin, CAST(sum(cnt) OVER (PARTITION BY bin ORDER BY c) AS BIGINT) AS n FROM leaf)"


def truth(name: str) -> str:
    return f", {_workload(name)}, truth AS (SELECT r.c, q.query_id, CAST(sum(r.n) AS BIGINT) AS exact FROM {name} q JOIN run r ON r.bin BETWEEN q.bin_lo AND q.bin_hi GROUP BY r.c, q.query_id)"


def scan(name: str, kind: str, scale: float) -> str:
    return truth(name) + f", scan AS (SELECT c, query_id, exact, exact + {rounded(laplace(f'{scale}::DOUBLE', 'scan', kind, 'c', 'query_id'))} AS answer FROM truth)"


def tree_nodes(updates: int, b: int) -> str:
    return f"""SELECT hi - size + 1 AS lo, hi, level, hi % (size * {b}) <> 0 AS is_root FROM (SELECT range AS hi FROM range(1, {updates + 1})) h, (SELECT CAST(range AS INTEGER) AS level, CAST(pow({b}, range - 1) AS BIGINT) AS size FROM range(1, 12)) WHERE hi % size = 0"""


def covers(updates: int) -> str:
    return f"""WITH RECURSIVE t AS (
  SELECT range AS c, range AS rest, CAST(0 AS BIGINT) AS lo, CAST(0 AS BIGINT) AS hi, 0 AS level FROM range(1, {updates + 1})
  UNION ALL SELECT c, rest - CAST(pow(2, floor(log2(rest))) AS BIGINT), hi + 1, hi + CAST(pow(2, floor(log2(rest))) AS BIGINT), CAST(floor(log2(rest)) AS INTEGER) + 1 FROM t WHERE rest > 0
) SELECT c, lo, hi, level FROM t WHERE level > 0"""


EVENT_UPDATES = "SELECT DISTINCT event_id // 500 + 1 AS i FROM events"


def covers_of(updates: str) -> str:
    """`covers` of as many updates as a query says."""
    return f"""WITH RECURSIVE t AS (
  SELECT c, c AS rest, CAST(0 AS BIGINT) AS lo, CAST(0 AS BIGINT) AS hi, 0 AS level FROM (SELECT unnest(range(1, ({updates}) + 1)) AS c)
  UNION ALL SELECT c, rest - CAST(pow(2, floor(log2(rest))) AS BIGINT), hi + 1, hi + CAST(pow(2, floor(log2(rest))) AS BIGINT), CAST(floor(log2(rest)) AS INTEGER) + 1 FROM t WHERE rest > 0
) SELECT c, lo, hi, level FROM t WHERE level > 0"""


def theory_variance(most: int, scale: float) -> str:
    return f"""WITH n AS ({covers(200)}) SELECT c AS k, 'tree' AS strategy, round(sum(2 * {scale}::DOUBLE * {scale}::DOUBLE * pow(2, level - 1) / (pow(2, level) - 1)), 4) AS variance FROM n GROUP BY c
UNION ALL SELECT range, 'scan', 80000.0::DOUBLE FROM range(1, 201) UNION ALL SELECT range, 'leaf', 2.0::DOUBLE * range FROM range(1, 201)"""


def joint() -> str:
    def grid(a: str, n: int, b: str, k: int, name: str) -> str:
        noise = rounded(laplace("2.0::DOUBLE", "joint", f"{a}+{b}", a, b))
        return f"""{name} AS (SELECT {a}, {b}, true_cnt, true_cnt + {noise} AS noisy FROM (SELECT CAST(x.range AS INTEGER) AS {a}, CAST(y.range AS INTEGER) AS {b}, count(lb.{a}) AS true_cnt FROM range({n}) x CROSS JOIN range({k}) y LEFT JOIN lb ON lb.{a} = x.range AND lb.{b} = y.range GROUP BY 1, 2))"""

    return ", ".join([line_bins(), grid("qty", 50, "disc", 11, "m0"), grid("flag", 3, "status", 2, "m1")])


def bounded_view() -> str:
    return """v AS (SELECT c_custkey, o_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON l_orderkey = o_orderkey),
kept AS (SELECT c_custkey, o_orderkey, l_linenumber, l_extendedprice FROM (SELECT *, row_number() OVER (PARTITION BY c_custkey ORDER BY o_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS place FROM v) WHERE place <= 5)"""


# Sequences of store updates, row by row


def stores(base: str, strategy: str = "tail", spill: bool = True, d: int = 56, m: int = 40, dummies: str = "bound") -> str:
    """base: `enc` (id, c, bin) and `synopsis` (lo, hi, level, bin, est), branching 2. Every update of a run of stores as rows: `state` has each row of every store and of the deferred buffer after each update c.

    kind: s a store's row, d a deferred one, x one that the update cut off; own: its bin; ib: the bin that its position means; pooled: it was
    sorted in this update; head: it kept its place in its bin. One step of the recursion is one update: rows of absorbed stores are
    split by their place in their bin, the pool is ranked, and places are given out.
    """
    serial = "coalesce((SELECT sum(q.n) FROM added q WHERE q.bin = a.bin AND q.i < a.i), 0)" if dummies == "synopsis" else f"(a.i - 1) * {d}"
    added = "SELECT i, bin, goal AS n FROM goals" if dummies == "synopsis" else f"SELECT i, bin, CAST({d} AS BIGINT) AS n FROM goals"
    tails = f"p < n - {d}" if strategy == "tail" else "false"
    placed = "place <= wanted" if spill else "inside"
    of_place = "e.bin" if spill else "own"
    ends = "LEFT JOIN ends e ON q.placed AND q.place > e.lo_end AND q.place <= e.hi_end" if spill else ""
    return base + f""", goals AS MATERIALIZED (SELECT hi AS i, bin, greatest(0, est) AS goal FROM synopsis
), roots AS MATERIALIZED (SELECT DISTINCT hi AS i, lo AS rlo, level - 1 AS absorbed FROM synopsis
), added AS MATERIALIZED ({added}
), fresh AS MATERIALIZED (
  SELECT c, bin AS own, true AS is_real, id AS ord FROM enc UNION ALL SELECT i, bin, false, unnest(range(first, first + n)) FROM (SELECT a.i, a.bin, CAST({serial} AS BIGINT) AS first, a.n FROM added a)
), state AS (
  SELECT CAST(0 AS BIGINT) AS c, CAST(0 AS INTEGER) AS own, false AS is_real, CAST(0 AS BIGINT) AS ord, CAST(0 AS BIGINT) AS lo, CAST(0 AS BIGINT) AS hi, CAST(0 AS INTEGER) AS ib, CAST(0 AS BIGINT) AS pos, '0' AS kind, false AS pooled, false AS head
  UNION ALL (
    WITH was AS MATERIALIZED (
      SELECT s.c + 1 AS c, s.own, s.is_real, s.ord, s.lo, s.hi, s.ib, s.pos, s.kind, r.rlo, r.absorbed, s.kind = 's' AND s.lo >= r.rlo AS taken FROM state s JOIN roots r ON r.i = s.c + 1 WHERE s.kind <> 'x'
      UNION ALL SELECT f.c, f.own, f.is_real, f.ord, 0, 0, 0, 0, 'n', r.rlo, r.absorbed, false FROM state s JOIN fresh f ON f.c = s.c + 1 JOIN roots r ON r.i = f.c WHERE s.kind = '0'
    ), cut AS MATERIALIZED (
      SELECT * EXCLUDE (p, n), taken AND {tails} AS head, kind IN ('d', 'n') OR (taken AND NOT {tails}) AS pooled
      FROM (SELECT *, row_number() OVER (PARTITION BY taken, lo, hi, ib ORDER BY pos) - 1 AS p, count(*) OVER (PARTITION BY taken, lo, hi, ib) AS n FROM was)
    ), want AS (
      SELECT g.bin, greatest(0, g.goal - count(h.ib)) AS want FROM (SELECT * FROM goals WHERE i = (SELECT max(c) FROM was)) g LEFT JOIN (SELECT ib FROM cut WHERE head) h ON h.ib = g.bin GROUP BY g.bin, g.goal
    ), ends AS MATERIALIZED (
      SELECT bin, hi_end, coalesce(lag(hi_end) OVER (ORDER BY bin), 0) AS lo_end FROM (SELECT bin, least(sum(want) OVER (ORDER BY bin), (SELECT count(*) FROM cut WHERE pooled)) AS hi_end FROM want)
    ), ranked AS (
      SELECT k.*, row_number() OVER (PARTITION BY k.own ORDER BY k.is_real DESC, k.ord) <= e.hi_end - e.lo_end AS inside, (SELECT max(hi_end) FROM ends) AS wanted FROM (SELECT * FROM cut WHERE pooled) k JOIN ends e ON e.bin = k.own
    ), queued AS (
      SELECT *, row_number() OVER (ORDER BY NOT inside, CASE WHEN inside THEN own WHEN is_real THEN 0 ELSE 1 END, CASE WHEN NOT inside THEN own WHEN is_real THEN 0 ELSE 1 END, ord) AS place FROM ranked
    ), judged AS (SELECT *, {placed} AS placed, place - count(*) FILTER (WHERE {placed}) OVER () AS waits, count(*) FILTER (WHERE NOT ({placed})) OVER () AS waiting FROM queued
    ), moved AS (
      SELECT q.c, q.own, q.is_real, q.ord, CAST({of_place} AS INTEGER) AS ib, q.rlo, q.place, q.waits <= greatest(0, q.waiting - {m * d} * q.absorbed) AS stays, q.placed FROM judged q {ends}
    ), store AS (
      SELECT c, own, is_real, ord, rlo, ib, head, row_number() OVER (ORDER BY ib, NOT head, old, spot) - 1 AS pos
      FROM (SELECT c, own, is_real, ord, rlo, ib, true AS head, lo AS old, pos AS spot FROM cut WHERE head UNION ALL SELECT c, own, is_real, ord, rlo, ib, false, 0, place FROM moved WHERE placed)
    )
    SELECT c, own, is_real, ord, rlo AS lo, c AS hi, ib, pos, 's' AS kind, NOT head AS pooled, head FROM store
    UNION ALL SELECT c, own, is_real, ord, 0, 0, 0, 0, CASE WHEN stays THEN 'd' ELSE 'x' END, true, false FROM moved WHERE NOT placed
    UNION ALL SELECT c, own, is_real, ord, lo, hi, ib, pos, kind, false, false FROM was WHERE kind = '0' OR (kind = 's' AND NOT taken)
  )
), made AS (SELECT * FROM state WHERE kind = 's' AND hi = c
), costs AS (
  SELECT s.c AS update_no, count(*) FILTER (WHERE pooled) AS secure_rows, count(*) FILTER (WHERE kind = 'd' AND is_real) AS deferred_real, count(*) FILTER (WHERE kind = 'd' AND NOT is_real) AS deferred_dummy,
         count(*) FILTER (WHERE kind = 'x' AND is_real) AS cut_real, count(*) FILTER (WHERE kind = 'x' AND NOT is_real) AS cut_dummy, count(*) FILTER (WHERE head) AS head_rows, count(*) FILTER (WHERE kind = 's' AND pooled) AS placed
  FROM state s WHERE s.c > 0 GROUP BY s.c
), residuals AS (
  SELECT g.i AS update_no, CAST(sum(greatest(0, g.goal - coalesce(h.n, 0))) AS BIGINT) AS wanted, CAST(sum(greatest(0, coalesce(h.n, 0) - g.goal)) AS BIGINT) AS negative_targets
  FROM goals g LEFT JOIN (SELECT c, ib, count(*) AS n FROM state WHERE head GROUP BY c, ib) h ON h.c = g.i AND h.ib = g.bin GROUP BY g.i
)"""


def run(cfg, leaf_sql: str | None = None) -> str:
    """`stores` of a configuration over events, or over another leaf."""
    made = synopsis(leaf_events(cfg.rows_per_update) if leaf_sql is None else leaf_sql, cfg.scale, cfg.height == 1)
    return "WITH RECURSIVE " + stores(made, cfg.strategy, cfg.spill, cfg.d, cfg.m, cfg.dummy_rule)


def epochs(leaf_sql: str, scale: float, size: int, levels: int) -> str:
    """`synopsis` of a run over several epochs of `size` updates: trees of their own, noise with a key for each epoch."""
    seed = f"CASE WHEN e = 0 THEN '{SEED}' ELSE concat('{SEED}/', e) END"
    u = f"((CAST(('0x' || substr(md5(concat_ws('|', {seed}, 'syn', lo, hi, bin, 'joint')), 1, 13)) AS BIGINT)::DOUBLE + 0.5::DOUBLE) / 4503599627370496.0::DOUBLE)"
    noise = rounded(f"(-{scale}::DOUBLE * sign({u} - 0.5::DOUBLE) * ln(1 - 2 * abs({u} - 0.5::DOUBLE)))")
    return leaf_sql + f""", lv AS (SELECT CAST(range AS INTEGER) AS level, CAST(pow(2, range - 1) AS BIGINT) AS size FROM range(1, {levels + 1})
), part AS (SELECT (c - 1) // {size} AS e, (c - 1) % {size} + 1 AS i, bin, cnt FROM leaf
), node AS (
  SELECT e, hi - size + 1 AS lo, hi, level, bin, CAST(sum(cnt) AS BIGINT) AS true_cnt FROM (SELECT p.*, lv.level, lv.size, ((p.i + lv.size - 1) // lv.size) * lv.size AS hi FROM part p, lv)
  WHERE hi <= {size} AND e * {size} + hi <= (SELECT k FROM upd) GROUP BY e, hi, level, bin, size
), noisy AS (SELECT *, true_cnt + {noise} AS noisy FROM node
), up AS (SELECT n.*, lv.level AS rl, lv.size AS rs, ((n.hi + lv.size - 1) // lv.size) * lv.size AS rh, CAST(pow(2, n.level - 1) AS BIGINT) AS weight FROM noisy n JOIN lv ON lv.level >= n.level
), synopsis AS (
  SELECT e * {size} + rh - rs + 1 AS lo, e * {size} + rh AS hi, rl AS level, bin, CAST(floor((2 * sum(weight * noisy) + (rs * 2 - 1)) / (2.0::DOUBLE * (rs * 2 - 1))) AS BIGINT) AS est
  FROM up WHERE rh <= {size} AND e * {size} + rh <= (SELECT k FROM upd) AND (rl = {levels} OR rh % (rs * 2) <> 0) GROUP BY e, rh, rs, rl, bin)"""


def fetched(name: str) -> str:
    """`fetched`: rows, reals and reals of the asked bins that each query gets from the stores after each update."""
    return f""", {_workload(name)}, held AS (SELECT c, ib, own, is_real, count(*) AS n FROM state WHERE kind = 's' GROUP BY c, ib, own, is_real
), got AS (
  SELECT h.c, q.query_id, sum(n) AS rows, sum(n) FILTER (WHERE is_real) AS reals, sum(n) FILTER (WHERE is_real AND own BETWEEN q.bin_lo AND q.bin_hi) AS own
  FROM {name} q JOIN held h ON h.ib BETWEEN q.bin_lo AND q.bin_hi GROUP BY h.c, q.query_id
), fetched AS (
  SELECT u.c, q.query_id, CAST(coalesce(g.rows, 0) AS BIGINT) AS rows, CAST(coalesce(g.reals, 0) AS BIGINT) AS reals, CAST(coalesce(g.own, 0) AS BIGINT) AS own
  FROM (SELECT DISTINCT c FROM state WHERE c > 0) u CROSS JOIN {name} q LEFT JOIN got g ON g.c = u.c AND g.query_id = q.query_id)"""


def record_error(name: str) -> str:
    """`errors` (c, queries, abs_error) of the records that queries get, against all that there are."""
    return fetched(name) + f""", run AS (SELECT c, bin, CAST(sum(cnt) OVER (PARTITION BY bin ORDER BY c) AS BIGINT) AS n FROM leaf
), truth AS (SELECT r.c, q.query_id, CAST(sum(r.n) AS BIGINT) AS exact FROM {name} q JOIN run r ON r.bin BETWEEN q.bin_lo AND q.bin_hi GROUP BY r.c, q.query_id
), errors AS (SELECT c, count(*) AS queries, CAST(sum(abs(own - exact)) AS BIGINT) AS abs_error FROM fetched JOIN truth USING (c, query_id) GROUP BY c)"""


def comparators(n: str) -> str:
    q = f"CAST(ceil(log2(greatest({n}, 1))) AS BIGINT)"
    return f"CAST(floor(CAST(pow(2, {q}) AS BIGINT) * {q} * ({q} + 1) / 4) AS BIGINT)"


def work(m: int = 40) -> str:
    """`work` (update_no, secure_rows, comparators, work) of each update."""
    return f""", work AS (SELECT CAST(update_no AS INTEGER) AS update_no, secure_rows, {comparators(f"(secure_rows + {m})")} AS comparators, 2 * {comparators(f"(secure_rows + {m})")} + secure_rows + {m} AS work FROM costs)"""


def consistent(leaf_sql: str, scale: float) -> str:
    """`consistent`: every node's average over its own subtree, then each parent's surplus handed down to its children in equal parts."""
    return noisy(leaf_sql, scale) + """, z AS MATERIALIZED (
  SELECT up.hi - up.size + 1 AS lo, up.hi, up.level, up.bin, sum(up.weight * up.noisy) / (pow(2, up.level) - 1) AS z
  FROM (SELECT n.bin, n.noisy, pow(2, n.level - 1) AS weight, lv.level, lv.size, ((n.hi + lv.size - 1) // lv.size) * lv.size AS hi FROM noisy n JOIN lv ON lv.level >= n.level) up
  WHERE up.hi <= (SELECT k FROM upd) GROUP BY up.hi, up.size, up.level, up.bin
), sums AS (SELECT CAST(ceil(hi / pow(2, level)) * pow(2, level) AS BIGINT) AS up, level + 1 AS level, bin, sum(z) AS s FROM z GROUP BY 1, 2, 3
), value AS (
  SELECT z.lo, z.hi, z.level, z.bin, z.z AS value FROM z WHERE CAST(ceil(hi / pow(2, level)) * pow(2, level) AS BIGINT) > (SELECT k FROM upd)
  UNION ALL SELECT z.lo, z.hi, z.level, z.bin, z.z + (v.value - b.s) / 2 FROM value v JOIN sums b ON b.up = v.hi AND b.level = v.level AND b.bin = v.bin JOIN z ON z.level = v.level - 1 AND z.bin = v.bin AND z.lo >= v.lo AND z.hi <= v.hi
)"""


def noisy_blocks(n: int) -> str:
    threshold, slot = rounded(laplace("2.0::DOUBLE", "threshold", "c")), rounded(laplace("4.0::DOUBLE", "slot", "id"))
    return f"""WITH RECURSIVE days AS (SELECT id, n, row_number() OVER (ORDER BY id) AS i, {slot} AS noise FROM (SELECT CAST(ts AS DATE) AS id, count(*) AS n FROM events GROUP BY 1)
), bounds AS (SELECT c, {n} + {threshold} AS b FROM (SELECT unnest(range(1, 10000)) AS c)
), t AS (
  SELECT CAST(0 AS BIGINT) AS i, CAST(0 AS BIGINT) AS update_no, CAST(1 AS BIGINT) AS following, CAST(0 AS BIGINT) AS held
  UNION ALL SELECT d.i, t.following, t.following + CASE WHEN t.held + d.n + d.noise >= b.b THEN 1 ELSE 0 END, CASE WHEN t.held + d.n + d.noise >= b.b THEN 0 ELSE t.held + d.n END
  FROM t JOIN days d ON d.i = t.i + 1 JOIN bounds b ON b.c = t.following
) SELECT update_no, count(*) AS slots FROM t WHERE i > 0 GROUP BY update_no"""


def two_draws() -> str:
    return """WITH RECURSIVE g AS (SELECT p, scale FROM (SELECT unnest([0.001, 0.05, 0.3]::DOUBLE[]) AS p), (SELECT unnest([1, 8]::DOUBLE[]) AS scale)
), t AS (
  SELECT p, scale, 0 AS n, 0.0::DOUBLE AS low, 10 + 4 * ln(1 / p) AS high FROM g
  UNION ALL SELECT p, scale, n + 1, CASE WHEN (1 + (low + high) / 4) * exp(-(low + high) / 2) > p THEN (low + high) / 2 ELSE low END, CASE WHEN (1 + (low + high) / 4) * exp(-(low + high) / 2) > p THEN high ELSE (low + high) / 2 END FROM t WHERE n < 200
) SELECT p, scale, round(high * scale, 6) AS bound FROM t WHERE n = 200"""


def theory_rows(d_leaf: int, d: int, n: int = 500, m: int = 40, updates: int = 200, levels: int = 8) -> str:
    return f"""WITH u AS (SELECT c, (SELECT count(*) FROM range(1, {levels}) k WHERE c % CAST(pow(2, k.range) AS BIGINT) = 0) AS above FROM (SELECT unnest(range(1, {updates + 1})) AS c))
SELECT c, 'leaf' AS strategy, CAST({n} + {d_leaf * m} AS DOUBLE) AS secure_rows FROM u UNION ALL SELECT c, 'full', CAST({n} * pow(2, above) + {m * d} AS DOUBLE) FROM u UNION ALL SELECT c, 'tail', CAST({n} + (above + 1) * {d * m} AS DOUBLE) FROM u"""


def ipf(rounds: int = 3) -> str:
    def grid(a: str, n: int, b: str, k: int, name: str) -> str:
        noise = rounded(laplace("2.0::DOUBLE", "joint", f"{a}+{b}", a, b))
        return f"""{name} AS (SELECT {a}, {b}, CAST(greatest(0, true_cnt + {noise}) AS DOUBLE) AS w FROM (SELECT CAST(x.range AS INTEGER) AS {a}, CAST(y.range AS INTEGER) AS {b}, count(lb.{a}) AS true_cnt FROM range({n}) x CROSS JOIN range({k}) y LEFT JOIN lb ON lb.{a} = x.range AND lb.{b} = y.range GROUP BY 1, 2))"""

    out = [line_bins(), grid("disc", 11, "flag", 3, "m0"), grid("flag", 3, "status", 2, "m1"), "e0 AS (SELECT disc, flag, status, 1.0::DOUBLE AS est FROM m0 JOIN m1 USING (flag))"]
    for i in range(2 * rounds):
        keys, m = (("disc, flag", "m0"), ("flag, status", "m1"))[i % 2]
        out.append(f"s{i} AS (SELECT {keys}, sum(est) AS s FROM e{i} GROUP BY {keys})")
        out.append(f"e{i + 1} AS (SELECT disc, flag, status, est * CASE WHEN s > 0 THEN w / s ELSE 0 END AS est FROM e{i} JOIN s{i} USING ({keys}) JOIN {m} USING ({keys}))")
    return "WITH " + ", ".join(out) + f" SELECT disc, flag, status, round(est, 4) AS est FROM e{2 * rounds}"


def line_bins() -> str:
    return "lb AS (SELECT CAST(least(49, greatest(0, floor(l_quantity) - 1)) AS INTEGER) AS qty, CAST(floor(l_discount * 100 + 0.5::DOUBLE) AS INTEGER) AS disc, CASE l_returnflag WHEN 'A' THEN 0 WHEN 'N' THEN 1 ELSE 2 END AS flag, CASE l_linestatus WHEN 'F' THEN 0 ELSE 1 END AS status, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice FROM lineitem)"
