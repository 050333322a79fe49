"""SQL that runs a small configuration again slot by slot, by recursion: no waves, no prefix sums, no Python.

The network has one row per node, a token one row per merge, and a run a single row whose lists hold all models.
"""

from __future__ import annotations

from tokenmesh.functions.portable import u_sql
from tokenmesh.plans.config import Cfg

WIDTH = 4  # three vector components and the constant


def shards_sql(cfg: Cfg) -> str:
    return f"""samples AS (SELECT vec_id::VARCHAR AS row_id, list_concat(embedding[1:{WIDTH - 1}]::DOUBLE[], [1.0::DOUBLE]) AS x, (label >= 5)::INTEGER AS y FROM embeddings),
ranked AS (SELECT *, row_number() OVER (ORDER BY md5(concat_ws('|', '{cfg.seed}', 'shard', row_id)), row_id) - 1 AS rank FROM samples),
shards AS (SELECT row_id, x, y, (rank % {cfg.nodes})::INTEGER AS node, rank // {cfg.nodes} AS idx FROM ranked),
sizes AS (SELECT node, count(*) AS n, count(*) / sum(count(*)) OVER () AS w FROM shards GROUP BY node)"""


def network_sql(cfg: Cfg) -> str:
    draw = u_sql(f"'{cfg.seed}'", "'edge'", "a.v", "b.v")
    mean = u_sql(f"'{cfg.seed}'", "'mean'", "least(src, dst)", "greatest(src, dst)")
    return f"""nodes AS (SELECT unnest(range({cfg.nodes}))::INTEGER AS v),
links AS (SELECT a.v AS src, b.v AS dst FROM nodes a JOIN nodes b ON a.v < b.v WHERE {draw} < {cfg.link_prob}),
edges AS (SELECT src, dst, {mean} * {cfg.max_mean_ms}::DOUBLE AS mean_ms FROM (SELECT src, dst FROM links UNION ALL SELECT dst, src FROM links)),
adjacency AS (SELECT v AS node, coalesce(list(dst ORDER BY dst) FILTER (dst IS NOT NULL), []) AS near, coalesce(list(mean_ms ORDER BY dst) FILTER (dst IS NOT NULL), []) AS means FROM nodes LEFT JOIN edges ON src = v GROUP BY v)"""


def starts_sql(cfg: Cfg) -> str:
    """Start nodes of up to two tokens, drawn without replacement."""
    first = f"floor({u_sql(f"'{cfg.seed}'", "'start'", 'rep', 0)} * {cfg.nodes})::INTEGER"
    second = f"floor({u_sql(f"'{cfg.seed}'", "'start'", 'rep', 1)} * {cfg.nodes - 1})::INTEGER"
    rows = f"SELECT rep, 0 AS token, {first} AS node FROM reps"
    if cfg.tokens == 2:
        rows += f" UNION ALL SELECT rep, 1, {second} + ({second} >= {first})::INTEGER FROM reps"
    return f"reps AS (SELECT unnest(range({cfg.reps}))::INTEGER AS rep), starts AS ({rows})"


def _decide(src: str, cfg: Cfg) -> str:
    ways = "near" if cfg.routing == "any_neighbour" else "list_filter(near, lambda v: NOT list_contains(vis3, v))"
    route, delay = (u_sql(f"'{cfg.seed}'", f"'{k}'", "rep", "token", "hop") for k in ("route", "delay"))
    shift = f" + {u_sql(f"'{cfg.seed}'", "'offset'", "node")} - {u_sql(f"'{cfg.seed}'", "'offset'", "target")}" if cfg.clock == "offset" else ""
    stay = "slot + 1" if cfg.parked == "fold_each_slot" else f"slot + {cfg.period} - slot % {cfg.period}"
    return f"""SELECT *, CASE WHEN hold THEN {stay} ELSE slot + delay END AS slot_end FROM (
 SELECT *, CASE WHEN NOT hold THEN greatest(1, ceil(-coalesce(means[list_position(near, target)], 0) * ln(1 - {delay}){shift}))::INTEGER END AS delay FROM (
  SELECT *, CASE WHEN hold THEN NULL WHEN len(ways) > 0 THEN ways[1 + floor({route} * len(ways))::INTEGER] ELSE par3[node + 1] END AS target FROM (
   SELECT *, {ways} AS ways FROM (
    SELECT *, CASE WHEN isnew THEN list_append(vis2, node) ELSE vis2 END AS vis3, CASE WHEN isnew THEN list_transform(parent, lambda x, i: CASE WHEN i = node + 1 THEN prev ELSE x END) ELSE parent END AS par3 FROM (
     SELECT *, NOT list_contains(vis2, node) AS isnew FROM (
      SELECT s.*, near, means, len(visited) = {cfg.nodes} AND slot % {cfg.period} <> 0 AS hold, CASE WHEN len(visited) = {cfg.nodes} THEN []::INTEGER[] ELSE visited END AS vis2, rnd + (len(visited) = {cfg.nodes} AND slot % {cfg.period} = 0)::INTEGER AS rnd2
      FROM {src} s JOIN adjacency USING (node)))))))"""


def itinerary_sql(cfg: Cfg) -> str:
    """walk: the states at every merge; itinerary: what was decided there."""
    none = "[" + ", ".join(["-1"] * cfg.nodes) + "]"
    return f"""{network_sql(cfg)}, {starts_sql(cfg)},
walk AS (
  SELECT rep, token, 0 AS hop, 0 AS rnd, node, node AS prev, 0 AS slot, []::INTEGER[] AS visited, {none}::INTEGER[] AS parent FROM starts
  UNION ALL
  SELECT rep, token, CASE WHEN hold THEN hop ELSE hop + 1 END, rnd2, CASE WHEN hold THEN node ELSE target END, CASE WHEN hold THEN prev ELSE node END, slot_end::INTEGER,
    CASE WHEN hold THEN visited ELSE vis3 END, CASE WHEN hold THEN parent ELSE par3 END
  FROM ({_decide('walk', cfg)}) WHERE slot_end < {cfg.slots}
),
itinerary AS (
  SELECT rep, token, hop, rnd2 AS round, CASE WHEN hold THEN 'hold' WHEN hop = 0 THEN 'start' ELSE 'arrive' END AS kind, node, prev, slot, slot_end::INTEGER AS slot_end, target AS next_node, delay AS delay_slots,
    CASE WHEN hold THEN len(visited) ELSE len(vis3) END::INTEGER AS n_visited, row_number() OVER (PARTITION BY rep ORDER BY slot, node, token) - 1 AS ord
  FROM ({_decide('walk', cfg)})
)"""


def draws_sql(cfg: Cfg) -> str:
    draw = u_sql(f"'{cfg.seed}'", "'draw'", "0", "node", "slot")
    lag = {"none": "0", "constant": str(cfg.max_lag), "straggler": f"CASE WHEN node = 0 THEN {cfg.max_lag} ELSE 0 END", "uniform": f"floor({u_sql(f"'{cfg.seed}'", "'lag'", '0', 'node', 'slot')} * {cfg.max_lag + 1})::INTEGER"}[cfg.lag]
    return f"""drawn AS (SELECT node, slot, floor({draw} * n)::BIGINT AS idx, slot + {lag} AS land FROM sizes, (SELECT unnest(range({cfg.slots}))::INTEGER AS slot)),
data AS (SELECT slot, list(x ORDER BY node) AS xs, list(y ORDER BY node) AS ys, list(land ORDER BY node) AS lands FROM drawn JOIN shards USING (node, idx) GROUP BY slot),
share AS (SELECT list(w ORDER BY node) AS w, sum(n) AS total FROM sizes)"""


def run_sql(cfg: Cfg, ops: str) -> str:
    """State after each operation. ops: (slot, place, kind, a, b, mat), in the order slot, place, a, b; local steps and averages are added."""
    n, d, size = cfg.nodes, WIDTH, 2 * WIDTH
    eta = "(1.0::DOUBLE / (10.0::DOUBLE + slot / 1000.0::DOUBLE))"
    dot = lambda a, k: " + ".join(f"{a}[{k * d + j}] * xs[i][{j}]" for j in range(1, d + 1))
    p1 = f"(1 / (1 + exp(({dot('m[i]', 0)}) - ({dot('m[i]', 1)}))))"
    grad = f"list_transform(m[i], lambda q, j: {eta} * ((CASE WHEN j <= {d} THEN 1 - {p1} - (ys[i] = 0)::INTEGER ELSE {p1} - (ys[i] = 1)::INTEGER END) * xs[i][(j - 1) % {d} + 1] + q / total))"
    each = lambda body: f"list_transform(range(1, {n + 1}), lambda i: {body})"
    zero, coords = "[" + ", ".join(["0.0"] * size) + "]::DOUBLE[]", f"range(1, {size + 1})"
    late = f"list_concat(pend, list_filter({each(f'{{land: lands[i], v: i, g: {grad}}}')}, lambda q: q.v = act OR act = 0))"
    landed = f"list_transform({coords}, lambda j: m[i][j] - coalesce(list_sum(list_transform(list_filter(pend2, lambda q: q.land = slot AND q.v = i), lambda q: q.g[j])), 0))"
    vec = lambda f: f"list_transform({coords}, lambda j: {f})"
    token = vec("g[b + 1][j] + w[a + 1] * (m[a + 1][j] - anc[a + 1][j])")
    merged = vec("anc[a + 1][j] + g2[b + 1][j] - seen[a + 1][b + 1][j]")
    put = lambda lst, at, new: f"list_transform({lst}, lambda q, i: CASE WHEN i = {at} + 1 THEN {new} ELSE q END)"
    mean = "coalesce(list_sum(list_transform(range(1, {0}), lambda i: w[i] * m[i][j])), 0)".format(n + 1)
    counted = f"CASE WHEN carrier >= 0 THEN m[carrier + 1][j] ELSE {mean} END"
    offset = f"{cfg.average_offset}::DOUBLE"
    stale = cfg.method == "gossip_async"  # models of earlier slots are mixed in, so they are kept
    past = (", []::DOUBLE[][][] AS hist", ", CASE WHEN kind = 'count' THEN list_append(hist, m3) ELSE hist END", ", r.hist") if stale else ("", "", "")
    took = vec("list_sum(list_transform(mat, lambda x: x[3] * hist[x[2]::INTEGER + 1][x[1]::INTEGER + 1][j])) + (1 - list_sum(list_transform(mat, lambda x: x[3]))) * m[a + 1][j]")
    take = f"WHEN 'take' THEN {put('m', 'a', took)}" if stale else ""
    return f"""steps AS (
  SELECT *, row_number() OVER (ORDER BY slot, place, a, b) AS n FROM (
    SELECT slot, 0 AS place, 'local' AS kind, 0 AS a, 0 AS b, NULL::DOUBLE[][] AS mat FROM lasting
    UNION ALL SELECT slot, 9, 'count', 0, 0, NULL FROM lasting
    UNION ALL SELECT slot, place, kind, a, b, mat FROM ({ops}) JOIN lasting USING (slot))
),
run AS (
  SELECT 0::BIGINT AS n, list_transform(range({n}), lambda i: {zero}) AS m, list_transform(range({n}), lambda i: {zero}) AS anc, list_transform(range({cfg.tokens}), lambda i: {zero}) AS g,
    list_transform(range({n}), lambda i: list_transform(range({cfg.tokens}), lambda k: {zero})) AS seen, []::STRUCT(land INTEGER, v BIGINT, g DOUBLE[])[] AS pend, {zero} AS s1, {zero} AS s2, {zero} AS s3, [0.0, 0.0, 0.0]::DOUBLE[] AS c{past[0]}
  UNION ALL
  SELECT n, m3 AS m, CASE WHEN kind = 'merge' THEN {put('anc', 'a', 'm3[a + 1]')} ELSE anc END, g2, CASE WHEN kind = 'merge' THEN {put('seen', 'a', 'list_transform(q, lambda z, k: CASE WHEN k = b + 1 THEN g2[b + 1] ELSE z END)')} ELSE seen END,
    list_filter(pend2, lambda q: q.land > slot),
    CASE WHEN kind = 'count' THEN {vec(f's1[j] + {counted}')} ELSE s1 END, CASE WHEN kind = 'count' THEN {vec(f's2[j] + (slot + 1) * ({counted})')} ELSE s2 END, CASE WHEN kind = 'count' THEN {vec(f's3[j] + ({offset} + slot) ** 2 * ({counted})')} ELSE s3 END,
    CASE WHEN kind = 'count' THEN [c[1] + 1, c[2] + slot + 1, c[3] + ({offset} + slot) ** 2] ELSE c END{past[1]}
  FROM (
    SELECT *, CASE kind WHEN 'local' THEN {each(landed)} WHEN 'merge' THEN {put('m', 'a', merged)}
      WHEN 'mix' THEN {each(vec(f'list_sum(list_transform(range(1, {n + 1}), lambda o: mat[i][o] * m[o][j]))'))}
      WHEN 'link' THEN {put('m', 'b', vec('0.5 * m[a + 1][j] + 0.5 * m[b + 1][j]'))} WHEN 'pass' THEN {put('m', 'b', 'm[a + 1]')} {take} ELSE m END AS m3
    FROM (
      SELECT *, CASE WHEN kind = 'local' THEN {late} ELSE pend END AS pend2, CASE WHEN kind = 'merge' THEN {put('g', 'b', token)} ELSE g END AS g2
      FROM (SELECT s.n, s.kind, s.a, s.b, s.mat, s.slot, r.m, r.anc, r.g, r.seen, r.pend, r.s1, r.s2, r.s3, r.c{past[2]}, d.xs, d.ys, d.lands, share.w, share.total, l.act, l.carrier
            FROM run r JOIN steps s ON s.n = r.n + 1 JOIN data d ON d.slot = s.slot JOIN lasting l ON l.slot = s.slot, share)))
),
final AS (SELECT run.*, (SELECT arg_max(carrier, slot) FROM lasting) AS carrier, (SELECT max(slot) + 1 FROM lasting) AS slots, share.w FROM run, share ORDER BY n DESC LIMIT 1),
models AS (
  SELECT 'last' AS which, {vec(counted)} AS model, slots FROM final
  UNION ALL SELECT 'uniform', {vec('s1[j] / c[1]')}, slots FROM final UNION ALL SELECT 'linear', {vec('s2[j] / c[2]')}, slots FROM final UNION ALL SELECT 'quadratic', {vec('s3[j] / c[3]')}, slots FROM final
  {"UNION ALL SELECT 'token', " + vec(f"list_sum(list_transform(range(1, {cfg.tokens + 1}), lambda r: g[r][j]))") + ", slots FROM final" if cfg.method == "token" else ""}
)"""


def all_slots(cfg: Cfg) -> str:
    return f"lasting AS (SELECT unnest(range({cfg.slots}))::INTEGER AS slot, 0 AS act, -1 AS carrier)"


def metropolis_sql(cfg: Cfg) -> str:
    n = cfg.nodes
    return f"""degree AS (SELECT src, count(*) AS k FROM edges GROUP BY src),
offdiag AS (SELECT e.src, e.dst, 1.0::DOUBLE / (1 + greatest(a.k, b.k)) AS q FROM edges e JOIN degree a ON a.src = e.src JOIN degree b ON b.src = e.dst),
full_mix AS (SELECT x.v AS src, y.v AS dst, CASE WHEN x.v = y.v THEN 1 - coalesce((SELECT sum(q) FROM offdiag o WHERE o.src = x.v), 0) ELSE coalesce((SELECT q FROM offdiag o WHERE o.src = x.v AND o.dst = y.v), 0) END AS q FROM nodes x, nodes y),
mixing AS (SELECT list(row ORDER BY src) AS mat FROM (SELECT src, list(q ORDER BY dst) AS row FROM full_mix GROUP BY src)),
exact AS (SELECT list_transform(range({n}), lambda i: w) AS mat FROM share)"""


def exchanges_sql(cfg: Cfg) -> str:
    """Exchanges of synchronous gossip in order, their waits, and the local slots that fit before the horizon."""
    more = f"UNION ALL SELECT slot, 2 AS place, unnest(range({cfg.mixes})) AS k FROM every WHERE (slot + 1) % {cfg.average_period} = 0" if cfg.method == "gossip_repeated_mix" else ""
    delay = u_sql(f"'{cfg.seed}'", "'gossip'", "0", "number", "src", "dst")
    return f"""every AS (SELECT unnest(range({cfg.slots}))::INTEGER AS slot),
exchanges AS (SELECT *, row_number() OVER (ORDER BY slot, place, k) AS number FROM (SELECT slot, 1 AS place, 0 AS k FROM every WHERE (slot + 1) % {cfg.period} = 0 {more})),
waits AS (SELECT slot, place, k, max(greatest(1, ceil(-mean_ms * ln(1 - {delay}))))::INTEGER AS wait FROM exchanges, edges GROUP BY ALL),
lasting AS (SELECT slot, 0 AS act, -1 AS carrier FROM every e WHERE slot + 1 + coalesce((SELECT sum(wait) FROM waits x WHERE x.slot < e.slot), 0) <= {cfg.slots})"""


def trips_sql(cfg: Cfg) -> str:
    """How long the two traversals of the network take before each exact average: depth-first rounds from node 0, all walked side by side."""
    none = "[" + ", ".join(["-1"] * cfg.nodes) + "]"
    decided = _decide(f"(SELECT * FROM walk WHERE len(visited) < {cfg.nodes})", cfg.but(period=1))  # never parked, and over when all are visited
    return f"""walk AS (
  SELECT 0 AS rep, (1000 + 2 * slot + trip)::INTEGER AS token, 0 AS hop, 0 AS rnd, 0 AS node, 0 AS prev, 0 AS slot, []::INTEGER[] AS visited, {none}::INTEGER[] AS parent, slot AS averaged
  FROM (SELECT unnest(range({cfg.slots}))::INTEGER AS slot), (SELECT unnest(range(2)) AS trip) WHERE (slot + 1) % {cfg.average_period} = 0
  UNION ALL SELECT rep, token, hop + 1, 0, target, node, slot_end::INTEGER, vis3, par3, averaged FROM ({decided})
),
trips AS (SELECT averaged AS slot, sum(delay) AS wait FROM ({decided}) GROUP BY averaged)"""


def arrivals_sql(cfg: Cfg) -> str:
    """Sends of every link, one after the other's arrival; the slots in which nodes have heard from enough neighbours; and what they mix in: [neighbour, slot sent, weight]."""
    delay = lambda t: f"greatest(1, ceil(-mean_ms * ln(1 - {u_sql(f"'{cfg.seed}'", "'send'", '0', 'src', 'dst', t)})))::INTEGER"
    need = {"all": "len(lands)", "majority": "len(lands) // 2 + 1", "one": "least(1, len(lands))"}[cfg.quorum]
    return f"""sends AS (SELECT src, dst, mean_ms, 0 AS sent, {delay('0')} AS land FROM edges UNION ALL SELECT src, dst, mean_ms, land, land + {delay('land')} FROM sends WHERE land < {cfg.slots}),
inbound AS (SELECT dst AS v, list(lands ORDER BY src) AS lands FROM (SELECT dst, src, list(land) AS lands FROM sends GROUP BY ALL) GROUP BY dst),
takes AS (
  SELECT v, -1 AS before, -1 AS slot FROM nodes
  UNION ALL SELECT v, slot, nxt FROM (
    SELECT v, slot, list_sort(list_filter(list_transform(lands, lambda l: list_min(list_filter(l, lambda x: x > slot))), lambda q: q IS NOT NULL))[{need}] AS nxt FROM takes JOIN inbound USING (v)) WHERE nxt < {cfg.slots}
),
heard AS (SELECT t.v, t.slot, s.src, max(s.sent) AS sent FROM takes t JOIN sends s ON s.dst = t.v AND s.land > t.before AND s.land <= t.slot GROUP BY ALL),
mixed AS (SELECT v, slot, list([src::DOUBLE, sent::DOUBLE, mixing.mat[v + 1][src + 1]] ORDER BY src) AS mat FROM heard, mixing GROUP BY ALL)"""


def trained(cfg: Cfg, tail: str | None = None) -> str:
    """The whole query: rounded coordinates of every reported model, or what ``tail`` selects from the run's parts."""
    seed = f"'{cfg.seed}'"
    parts = [shards_sql(cfg)]
    if cfg.method == "token":
        parts += [itinerary_sql(cfg), draws_sql(cfg), all_slots(cfg)]
        ops = "SELECT slot, 1 AS place, 'merge' AS kind, node AS a, token AS b, NULL::DOUBLE[][] AS mat FROM itinerary WHERE rep = 0"
    elif cfg.method in ("local_only", "single_node"):
        parts += [draws_sql(cfg), all_slots(cfg)]
        ops = "SELECT 0 AS slot, 1 AS place, 'none' AS kind, 0 AS a, 0 AS b, NULL::DOUBLE[][] AS mat WHERE false"
    elif cfg.method in ("gossip_sync", "gossip_repeated_mix"):
        parts += [network_sql(cfg), draws_sql(cfg), metropolis_sql(cfg), exchanges_sql(cfg)]
        ops = "SELECT slot, place, 'mix' AS kind, k AS a, 0 AS b, mat FROM exchanges, mixing"
    elif cfg.method == "gossip_exact_avg":
        late = "(SELECT slot, wait FROM waits UNION ALL SELECT slot, wait FROM trips)"
        parts += [network_sql(cfg), draws_sql(cfg), metropolis_sql(cfg), trips_sql(cfg), exchanges_sql(cfg).replace("FROM waits x", f"FROM {late} x")]
        ops = f"SELECT slot, place, 'mix' AS kind, k AS a, 0 AS b, mat FROM exchanges, mixing UNION ALL SELECT slot, 2, 'mix', 0, 0, mat FROM every, exact WHERE (slot + 1) % {cfg.average_period} = 0"
    elif cfg.method == "server_avg":
        way = lambda k: f"greatest(1, ceil(-{u_sql(seed, "'server'", 'v')} * {cfg.max_mean_ms}::DOUBLE * ln(1 - {u_sql(seed, f"'{k}'", '0', 'slot', 'v')})))"
        parts += [network_sql(cfg), draws_sql(cfg), metropolis_sql(cfg), f"""every AS (SELECT unnest(range({cfg.slots}))::INTEGER AS slot),
waits AS (SELECT slot, max({way('up')} + {way('down')}) AS wait FROM every, nodes WHERE (slot + 1) % {cfg.period} = 0 GROUP BY slot),
lasting AS (SELECT slot, 0 AS act, -1 AS carrier FROM every e WHERE slot + 1 + coalesce((SELECT sum(wait) FROM waits x WHERE x.slot < e.slot), 0) <= {cfg.slots})"""]
        ops = "SELECT slot, 1 AS place, 'mix' AS kind, 0 AS a, 0 AS b, mat FROM waits, exact"
    elif cfg.method == "gossip_async":
        parts += [network_sql(cfg), draws_sql(cfg), metropolis_sql(cfg), all_slots(cfg), arrivals_sql(cfg)]
        ops = "SELECT slot, 1 AS place, 'take' AS kind, v AS a, 0 AS b, mat FROM mixed"
    elif cfg.method == "gossip_single_link":
        parts += [network_sql(cfg), draws_sql(cfg), all_slots(cfg)]
        ops = f"""SELECT slot, 1 AS place, 'link' AS kind, src AS a, dst AS b, NULL::DOUBLE[][] AS mat FROM (SELECT slot, floor({u_sql(seed, "'link'", '0', 'slot')} * (SELECT count(*) FROM edges)) AS k FROM lasting)
  JOIN (SELECT *, row_number() OVER (ORDER BY src, dst) - 1 AS k FROM edges) USING (k)"""
    elif cfg.method == "walk_uniform":
        delay, go = (u_sql(seed, f"'{k}'", "0", "slot") for k in ("delay", "walk"))
        step = f"""SELECT slot, ms, node, near[1 + floor({go} * len(near))::INTEGER] AS nxt, means[1 + floor({go} * len(near))::INTEGER] AS mean FROM path JOIN adjacency USING (node)"""
        parts += [network_sql(cfg), draws_sql(cfg), f"""path AS (
  SELECT 0 AS slot, floor({u_sql(seed, "'start'", '0', '0')} * {cfg.nodes})::INTEGER AS node, 0 AS ms
  UNION ALL SELECT slot + 1, nxt, (ms + 1 + greatest(1, ceil(-mean * ln(1 - {delay}))))::INTEGER FROM ({step}) WHERE ms + 2 + greatest(1, ceil(-mean * ln(1 - {delay}))) <= {cfg.slots}),
legs AS ({step}), lasting AS (SELECT slot, node + 1 AS act, nxt AS carrier FROM legs)"""]
        ops = "SELECT slot, 1 AS place, 'pass' AS kind, node AS a, nxt AS b, NULL::DOUBLE[][] AS mat FROM legs"
    else:
        raise ValueError(f"{cfg.method} has no recursive form")
    return f"WITH RECURSIVE {', '.join(parts)}, {run_sql(cfg, ops)}\n{tail}" if tail else f"WITH RECURSIVE {', '.join(parts)}, {run_sql(cfg, ops)}\nSELECT 0 AS rep, slots AS slot, which, unnest(range({2 * WIDTH}))::INTEGER AS coord, round(unnest(model), 6) + 0.0 AS value FROM models"
