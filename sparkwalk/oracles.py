"""DuckDB SQL that recomputes graphs, slots, laws and walks from the base tables.

Independent of the engine: one recursion of a walk is one dart. Pieces are common table
expressions; `sql` puts a WITH in front of those a query names.
"""

from __future__ import annotations

from sparkwalk.functions.counter_rng import APPENDIX, COIN, HEIGHT, MODULUS, SCAN, SCHEME, SLOT, START, STOP, draw_sql

M = MODULUS


def undirected(e0: str) -> str:
    return f"e0 AS ({e0}), edges AS (SELECT src, dst, w, etype FROM e0 UNION ALL SELECT dst, src, w, etype FROM e0)"


SUPPLY = "SELECT 2 * l_partkey AS src, 2 * l_suppkey + 1 AS dst, {w} AS w, 0 AS etype FROM lineitem GROUP BY 1, 2"
COPURCHASE = """SELECT 2 * a.l_partkey AS src, 2 * b.l_partkey AS dst, count(*)::BIGINT AS w, 0 AS etype
  FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) b
  ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY 1, 2"""
COMMERCE = """SELECT 8 * o_custkey AS src, 8 * o_orderkey + 1 AS dst, 1::BIGINT AS w, 0 AS etype FROM orders
  UNION ALL SELECT DISTINCT 8 * l_orderkey + 1, 8 * l_partkey + 2, 1::BIGINT, 1 FROM lineitem
  UNION ALL SELECT DISTINCT 8 * l_partkey + 2, 8 * l_suppkey + 3, 1::BIGINT, 2 FROM lineitem
  UNION ALL SELECT 8 * s_suppkey + 3, 8 * s_nationkey + 4, 1::BIGINT, 3 FROM supplier
  UNION ALL SELECT 8 * c_nationkey + 4, 8 * c_custkey, 1::BIGINT, 4 FROM customer"""
WORDNET = r"""SELECT least(x.id, y.id) AS src, greatest(x.id, y.id) AS dst, count(*)::BIGINT AS w, 0 AS etype FROM (
    SELECT word, lead(word) OVER (PARTITION BY doc_id ORDER BY pos) AS nxt FROM ws) p
  JOIN rk x ON x.word = p.word JOIN rk y ON y.word = p.nxt WHERE p.nxt <> p.word GROUP BY 1, 2"""
WORDNET_PARTS = r"""ws AS (SELECT doc_id, unnest(wl) AS word, generate_subscripts(wl, 1) AS pos FROM (
    SELECT doc_id, regexp_extract_all(lower(text), '[a-z]+') AS wl FROM documents)),
  rk AS (SELECT word, row_number() OVER (ORDER BY word) - 1 AS id FROM (SELECT DISTINCT word FROM ws)), """

GRAPHS = {
    "supply": undirected(SUPPLY.format(w="sum(l_quantity)::BIGINT")),
    "copurchase": undirected(COPURCHASE),
    "retail": undirected(COPURCHASE + " UNION ALL " + SUPPLY.format(w="count(*)::BIGINT")),
    "commerce": undirected(COMMERCE),
    "wordnet": WORDNET_PARTS + undirected(WORDNET),
    "similar": """vv AS (SELECT vec_id, embedding::DOUBLE[] AS e, sqrt(list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[])) AS norm FROM embeddings),
        edges AS (SELECT src, dst, 1::BIGINT AS w, 0 AS etype FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY list_inner_product(a.e, b.e) / (a.norm * b.norm) DESC, b.vec_id) AS r
        FROM vv a JOIN vv b ON a.vec_id <> b.vec_id) WHERE r <= 10)""",
    "sessions": """edges AS (SELECT user_id AS src, nxt AS dst, count(*)::BIGINT AS w, 0 AS etype FROM (
        SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL AND nxt <> user_id GROUP BY 1, 2)""",
    "hyperlinks": """lk AS (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages),
        tg AS (SELECT href, row_number() OVER (ORDER BY href) - 1 + (SELECT max(page_id) + 1 FROM pages) AS t FROM (SELECT DISTINCT href FROM lk)),
        edges AS (SELECT page_id AS src, t AS dst, count(*)::BIGINT AS w, 0 AS etype FROM lk JOIN tg USING (href) GROUP BY 1, 2)""",
    "turns": """edges AS (SELECT CASE role WHEN 'assistant' THEN 0 WHEN 'system' THEN 1 ELSE 2 END::BIGINT AS src,
        CASE nxt WHEN 'assistant' THEN 0 WHEN 'system' THEN 1 ELSE 2 END::BIGINT AS dst, count(*)::BIGINT AS w, 0 AS etype FROM (
        SELECT role, lead(role) OVER (PARTITION BY conv_id ORDER BY turn, text) AS nxt FROM conversations) WHERE nxt IS NOT NULL GROUP BY 1, 2)""",
}


def hash_weighted(graph: str, lo: int = 1000, span: int = 4000, seed: int = 42) -> str:
    """The graph with drawn weights."""
    inner = GRAPHS[graph].replace("edges AS (", "plain AS (", 1) if graph in GRAPHS else graph
    return f"{inner}, edges AS (SELECT src, dst, ({lo} + ({draw_sql(seed, 'least(src, dst)', 'greatest(src, dst)', '0')} * {span}) // {M})::BIGINT AS w, etype FROM plain)"


def hash_typed(graph: str, n: int = 5, seed: int = 42) -> str:
    inner = GRAPHS[graph].replace("edges AS (", "plain AS (", 1)
    return f"{inner}, edges AS (SELECT src, dst, w, (({draw_sql(seed, 'least(src, dst)', 'greatest(src, dst)', '1')} * {n}) // {M})::INT AS etype FROM plain)"


VERTICES = """vx AS (SELECT v, count(s)::BIGINT AS deg, coalesce(sum(w), 0)::BIGINT AS wsum FROM (
    SELECT src AS v, src AS s, w FROM edges UNION ALL SELECT DISTINCT dst, NULL::BIGINT, 0::BIGINT FROM edges) GROUP BY v),
  slots AS (SELECT src AS v, row_number() OVER (PARTITION BY src ORDER BY dst, etype) - 1 AS slot, dst, w, etype,
    (sum(w) OVER (PARTITION BY src ORDER BY dst, etype))::BIGINT AS hi FROM edges)"""
STARTS = "starts AS (SELECT row_number() OVER (ORDER BY v) - 1 AS walker, v FROM vx)"
ALIAS = """al0 AS (SELECT s.v, s.slot, s.dst, s.w, s.etype, x.deg, x.wsum, s.w * x.deg AS sc FROM slots s JOIN vx x USING (v)),
  al1 AS (SELECT *, sc > wsum AS heavy, (sum(CASE WHEN sc <= wsum THEN wsum - sc ELSE 0 END) OVER (PARTITION BY v ORDER BY slot))::BIGINT AS dd,
    (sum(CASE WHEN sc > wsum THEN sc - wsum ELSE 0 END) OVER (PARTITION BY v ORDER BY slot))::BIGINT AS xx FROM al0),
  al2 AS (SELECT a.v, a.slot, a.dst, a.w, a.etype, a.deg, a.wsum, a.heavy, a.sc, a.xx,
    CASE WHEN a.heavy THEN (SELECT min(b.dd) FROM al1 b WHERE b.v = a.v AND NOT b.heavy AND b.dd >= a.xx) END AS reached,
    CASE WHEN a.heavy THEN (SELECT min(b.slot) FROM al1 b WHERE b.v = a.v AND b.heavy AND b.slot > a.slot)
      ELSE (SELECT min(b.slot) FROM al1 b WHERE b.v = a.v AND b.heavy AND b.xx > a.dd - (a.wsum - a.sc)) END AS partner FROM al1 a),
  alias AS (SELECT v, slot, dst, w, etype, deg, wsum, cut::BIGINT AS cut, CASE WHEN cut = wsum THEN slot ELSE partner END AS alt_slot FROM (
    SELECT *, CASE WHEN NOT heavy THEN sc WHEN partner IS NULL THEN wsum ELSE wsum + xx - reached END AS cut FROM al2))"""


def with_(*parts: str) -> str:
    return "WITH RECURSIVE " + ",\n  ".join(parts)


def d(lane: int, trial: str = "t.trial", seed: int = 42) -> str:
    return draw_sql(seed, "t.walker", "t.step", trial, str(lane))


def candidate(sampler: str) -> str:
    """Joins that add s: the candidate edge of each walker t, x: its vertex."""
    if sampler == "uniform":
        return f"JOIN vx x ON x.v = t.cur JOIN slots s ON s.v = t.cur AND s.slot = ({d(SLOT)} * x.deg) // {M}"
    if sampler == "prefix":
        return f"JOIN vx x ON x.v = t.cur JOIN slots s ON s.v = t.cur AND s.hi - s.w <= ({d(SLOT)} * x.wsum) // {M} AND ({d(SLOT)} * x.wsum) // {M} < s.hi"
    return f"""JOIN vx x ON x.v = t.cur JOIN alias k ON k.v = t.cur AND k.slot = ({d(SLOT)} * x.deg) // {M}
      JOIN slots s ON s.v = t.cur AND s.slot = CASE WHEN ({d(COIN)} * x.wsum) // {M} < k.cut THEN k.slot ELSE k.alt_slot END"""


def static_walk(length: int | None, sampler: str = "uniform", stop: tuple[int, int] | None = None, seed: int = 42) -> str:
    """walk(walker, step, trial, cur, ended): ended 1 when the coin stopped the walk at this step.
    Without a `length` the coin alone ends it."""
    within = "" if length is None else f"t.step < {length} AND "
    coin = f"({d(STOP, '0')} * {stop[1]} < {stop[0]} * {M}::BIGINT)::INT" if stop else "0"
    body = f"""walk AS (SELECT walker, 0::BIGINT AS step, 0::BIGINT AS trial, v AS cur, 0 AS ended FROM starts
  UNION ALL SELECT t.walker, t.step + 1, 0::BIGINT, s.dst, {coin} FROM walk t {candidate(sampler)} WHERE {within}t.ended = 0)"""
    return body.replace("[42::BIGINT", f"[{seed}::BIGINT")


def second_order_walk(length: int, p: float, q: float, sampler: str = "uniform", floor: bool = True, fold: bool = False, weighted: bool = False, folded: bool = False, starts: str = "starts", name: str = "walk") -> str:
    """name(walker, step, trial, prev, cur, pw, moved, evals, pre, app, ask): a row a dart, after it."""
    back, out = 1 / p, 1 / q
    rest = max(1.0, out)
    fold = fold and back > rest
    upper = rest if fold else max(back, rest)
    lower = min(back, 1.0, out)
    top = f"{upper}::DOUBLE" + (" * (SELECT max(w) FROM edges)" if folded else "")
    mass = f"{upper}::DOUBLE * " + ("x.wsum" if weighted else "x.deg")
    app = f"(t.prev >= 0 AND {d(APPENDIX)}::DOUBLE * ({mass} + {'t.pw' if weighted else '1'} * {back - upper}::DOUBLE) >= {mass} * {M}::DOUBLE)" if fold else "false"
    pre = f"(h1::DOUBLE * {top} < {lower}::DOUBLE * {M}::DOUBLE)" if floor else "false"
    pd = f"CASE WHEN prev < 0 THEN {upper}::DOUBLE WHEN dst = prev THEN {min(back, upper)}::DOUBLE WHEN near THEN 1.0::DOUBLE ELSE {out}::DOUBLE END" + (" * ew" if folded else "")
    return f"""{name} AS (SELECT walker, 0::BIGINT AS step, 0::BIGINT AS trial, -1::BIGINT AS prev, v AS cur, 0::BIGINT AS pw, false AS moved, 0 AS evals, 0 AS pre, 0 AS app, 0 AS ask FROM {starts}
  UNION ALL SELECT walker, step + ok::INT, CASE WHEN ok THEN 0 ELSE trial + 1 END, CASE WHEN ok THEN cur ELSE prev END, CASE WHEN app THEN prev WHEN ok THEN dst ELSE cur END,
    CASE WHEN app THEN pw WHEN ok THEN ew ELSE pw END, ok, (NOT pre)::INT, pre::INT, app::INT, (NOT app AND NOT pre AND prev >= 0 AND dst <> prev)::INT FROM (
    SELECT *, app OR pre OR h1::DOUBLE * {top} < ({pd}) * {M}::DOUBLE AS ok FROM (
      SELECT *, NOT app AND {pre} AS pre FROM (
        SELECT t.walker, t.step, t.trial, t.prev, t.cur, t.pw, s.dst, s.w AS ew, a.src IS NOT NULL AS near, {d(HEIGHT)} AS h1, {app} AS app
        FROM {name} t {candidate('uniform' if folded else sampler)} LEFT JOIN edges a ON a.src = t.prev AND a.dst = s.dst WHERE t.step < {length})))) """


def wanted(schemes: list[list[int]]) -> tuple[str, str]:
    """The type a walker t wants at its step, and the draw of its scheme."""
    table = "[" + ", ".join(str(s) for s in schemes) + "]"
    return f"({table})[t.scheme + 1][t.step % {len(schemes[0])} + 1]", f"(({draw_sql(42, 'walker', '0', '0', str(SCHEME))} * {len(schemes)}) // {M})::INT"


def typed_scan_walk(length: int, schemes: list[list[int]]) -> str:
    """walk(walker, step, cur, scheme): of all out-edges those of the wanted type, one of them drawn."""
    want, first = wanted(schemes)
    return f"""walk AS (SELECT walker, 0::BIGINT AS step, v AS cur, {first} AS scheme FROM starts
  UNION ALL SELECT walker, step + 1, dst, scheme FROM ({_typed_fan(want, length)}) WHERE al > 0 AND (h * al) // {M} < hi AND (h * al) // {M} >= hi - m)"""


def _typed_fan(want: str, length: int, only: str = "true") -> str:
    m = f"(e.etype = {want})::BIGINT"
    return f"""SELECT t.walker, t.step, t.scheme, e.dst, {m} AS m, sum({m}) OVER (PARTITION BY t.walker ORDER BY e.dst, e.etype) AS hi, sum({m}) OVER (PARTITION BY t.walker) AS al,
    {draw_sql(42, 't.walker', 't.step', '0', str(SCAN))} AS h FROM walk t JOIN edges e ON e.src = t.cur WHERE t.step < {length} AND {only}"""


def bounded_walk(length: int, schemes: list[list[int]], most: int) -> str:
    """walk(walker, step, trial, cur, scheme, moved): darts, and a scan once `most` have missed."""
    want, first = wanted(schemes)
    return f"""td AS (SELECT src AS v, etype, count(*) AS deg FROM edges GROUP BY 1, 2),
  walk AS (SELECT walker, 0::BIGINT AS step, 0::BIGINT AS trial, v AS cur, {first} AS scheme, true AS moved FROM starts
  UNION ALL (SELECT walker, step + ok::INT, CASE WHEN ok THEN 0 ELSE trial + 1 END, CASE WHEN ok THEN dst ELSE cur END, scheme, ok FROM (
      SELECT t.walker, t.step, t.trial, t.cur, t.scheme, s.dst, s.etype = {want} AS ok FROM walk t JOIN td k ON k.v = t.cur AND k.etype = {want} {candidate('uniform')} WHERE t.step < {length} AND t.trial < {most})
    UNION ALL SELECT walker, step + 1, 0, dst, scheme, true FROM ({_typed_fan(want, length, f't.trial >= {most}')}) WHERE al > 0 AND (h * al) // {M} < hi AND (h * al) // {M} >= hi - m))"""


def typed_walk(length: int, schemes: list[list[int]], stratified: bool = False, sampler: str = "uniform") -> str:
    """walk(walker, step, trial, cur, scheme, etype, moved, evals)."""
    want, first = wanted(schemes)
    if stratified:
        step = f"""SELECT t.walker, t.step + 1, 0::BIGINT, s.dst, t.scheme, s.etype, true, 1 FROM walk t JOIN td k ON k.v = t.cur AND k.etype = {want}
    JOIN ts s ON s.v = t.cur AND s.etype = k.etype AND s.slot = ({d(SLOT)} * k.deg) // {M} WHERE t.step < {length}"""
    else:
        step = f"""SELECT walker, step + ok::INT, CASE WHEN ok THEN 0 ELSE trial + 1 END, CASE WHEN ok THEN dst ELSE cur END, scheme, etype, ok, 1 FROM (
    SELECT t.walker, t.step, t.trial, t.cur, t.scheme, s.dst, s.etype, s.etype = {want} AS ok FROM walk t JOIN td k ON k.v = t.cur AND k.etype = {want} {candidate(sampler)} WHERE t.step < {length}) z(walker, step, trial, cur, scheme, dst, etype, ok)"""
    return f"""ts AS (SELECT src AS v, etype, row_number() OVER (PARTITION BY src, etype ORDER BY dst) - 1 AS slot, dst FROM edges),
  td AS (SELECT src AS v, etype, count(*) AS deg FROM edges GROUP BY 1, 2),
  walk AS (SELECT walker, 0::BIGINT AS step, 0::BIGINT AS trial, v AS cur, {first} AS scheme, NULL::INT AS etype, true AS moved, 0 AS evals FROM starts
  UNION ALL {step})"""


def scan_walk(length: int, mass: str = "e.w", prev: bool = False) -> str:
    """walk(walker, step, prev, cur, deg): every out-edge of every walker, then the one drawn."""
    near = "LEFT JOIN edges a ON a.src = t.prev AND a.dst = e.dst" if prev else ""
    return f"""walk AS (SELECT walker, 0::BIGINT AS step, -1::BIGINT AS prev, v AS cur, 0::BIGINT AS deg FROM starts
  UNION ALL SELECT walker, step + 1, cur, dst, deg FROM (
    SELECT t.walker, t.step, t.cur, e.dst, {mass} AS m, sum({mass}) OVER (PARTITION BY t.walker ORDER BY e.dst, e.etype) AS hi, sum({mass}) OVER (PARTITION BY t.walker) AS al,
      count(*) OVER (PARTITION BY t.walker) AS deg, {draw_sql(42, 't.walker', 't.step', '0', str(SCAN))} AS h
    FROM walk t JOIN edges e ON e.src = t.cur {near} WHERE t.step < {length}) WHERE (h * al) // {M} < hi AND (h * al) // {M} >= hi - m)"""


def two_phase_dynamic_walk(length: int, mass: str, groups: int = 8) -> str:
    """walk(walker, step, prev, cur, evals): all out-edges, a group of them by its mass, then an edge of it."""
    draw = lambda lane: draw_sql(42, "t.walker", "t.step", "0", str(lane))
    return f"""walk AS (SELECT walker, 0::BIGINT AS step, -1::BIGINT AS prev, v AS cur, 0::BIGINT AS evals FROM starts
  UNION ALL SELECT walker, step + 1, cur, dst, evals FROM (
    SELECT *, sum(m) OVER (PARTITION BY walker) AS al, sum(m) OVER (PARTITION BY walker, grp) AS gm, sum(m) OVER (PARTITION BY walker ORDER BY grp) AS ghi,
      sum(m) OVER (PARTITION BY walker, grp ORDER BY dst, etype) AS ehi, count(*) OVER (PARTITION BY walker) AS evals FROM (
      SELECT t.walker, t.step, t.cur, e.dst, e.etype, e.dst % {groups} AS grp, {mass} AS m, {draw(8)} AS hg, {draw(7)} AS hi
      FROM walk t JOIN edges e ON e.src = t.cur LEFT JOIN edges a ON a.src = t.prev AND a.dst = e.dst WHERE t.step < {length}))
  WHERE (hg * al) // {M} < ghi AND (hg * al) // {M} >= ghi - gm AND (hi * gm) // {M} < ehi AND (hi * gm) // {M} >= ehi - m)"""


def degree_stats_sql(graph: str) -> str:
    return f"""{with_(GRAPHS[graph], VERTICES)} SELECT count(*) AS vertices, sum(deg)::BIGINT AS edges, round(avg(deg), 6) AS deg_mean,
  round(var_pop(deg), 6) AS deg_var, max(deg) AS deg_max, round(sum(deg::DOUBLE * deg) / sum(deg), 6) AS deg_size_biased FROM vx"""


def ledger_columns(name: str = "walk") -> str:
    return f"""SELECT count(*) FILTER (WHERE moved) AS moves, count(*) AS trials, coalesce(sum(evals), 0)::BIGINT AS evals, coalesce(sum(pre), 0)::BIGINT AS preaccepts,
  coalesce(sum(app), 0)::BIGINT AS appendix, coalesce(sum(ask), 0)::BIGINT AS queries FROM {name} WHERE step > 0 OR trial > 0"""


__all__ = ["START", "STARTS", "ALIAS", "GRAPHS", "VERTICES", "candidate", "d", "degree_stats_sql", "draw_sql", "hash_typed", "hash_weighted", "ledger_columns", "scan_walk", "second_order_walk", "static_walk", "typed_walk", "with_"]
