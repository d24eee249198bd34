"""SQL pieces for the oracles: hashed numbers, views, scores, count polynomials."""

from __future__ import annotations


def h(key: str, stream: int | str) -> str:
    return f"(('0x' || substr(md5({key} || ':' || {stream}), 1, 8))::BIGINT / 4294967296.0::DOUBLE)"


def normal(key: str, a: int, b: int) -> str:
    return f"(sqrt(-2.0::DOUBLE * ln(greatest({h(key, a)}, 1e-12::DOUBLE))) * cos(6.283185307179586::DOUBLE * {h(key, b)}))"


def dot(a: str, b: str, d: int = 3) -> str:
    return "(" + " + ".join(f"{a}[{j}] * {b}[{j}]" for j in range(1, d + 1)) + ")"


def norm(a: str, d: int = 3) -> str:
    return f"sqrt({dot(a, a, d)})"


def prefs(count: int, k: int = 6, d: int = 3, first: int = 1, dist: str = "uniform") -> str:
    def weight(j: int) -> str:
        u = h("q::VARCHAR", 20 + j)
        value = {"uniform": u, "gaussian": f"(0.5::DOUBLE + 0.2::DOUBLE * {normal('q::VARCHAR', 20 + j, 40 + j)})", "skew": f"({u} * {u} * {u} * {u} * {u})"}[dist]
        return f"round(least(greatest({value}, 0.001::DOUBLE), 1.0::DOUBLE), 9)"

    return f"prefs AS MATERIALIZED (SELECT q::INTEGER AS query_id, [{', '.join(weight(j) for j in range(1, d + 1))}] AS weights, {k} AS k FROM range({first}, {first + count}) t(q))"


def customer_prefs(d: int = 3, k: int = 6) -> str:
    axes = ["(c_acctbal + 1000.0::DOUBLE) / 11000.0::DOUBLE", "(c_nationkey + 1) / 25.0::DOUBLE"] + [h("c_custkey::VARCHAR", 20 + j) for j in range(3, d + 1)]
    weights = ", ".join(f"round(least(greatest({a}, 0.001::DOUBLE), 1.0::DOUBLE), 9)" for a in axes[:d])
    return f"prefs AS MATERIALIZED (SELECT c_custkey::BIGINT AS query_id, [{weights}] AS weights, {k} AS k FROM customer)"


def orders(rmax: float = 0.03, d: int = 3, n: int | None = None, location: str = "U") -> str:
    axes = ["(o_totalprice - 1000.0::DOUBLE) / 499000.0::DOUBLE", "date_diff('day', DATE '1995-01-01', o_orderdate::DATE) / 2404.0::DOUBLE"]
    axes = [f"least(greatest({a}, 0.0::DOUBLE), 1.0::DOUBLE)" for a in axes] + [h("o_orderkey::VARCHAR", j) for j in range(3, d + 1)]
    if location == "S":
        axes = [f"pow({a}, {1 / (1 - 0.8)!r}::DOUBLE)" for a in axes]
    center = ", ".join(f"round({a}, 9)" for a in axes[:d])
    where = f" WHERE o_orderkey < {n}" if n else ""
    return f"objs AS MATERIALIZED (SELECT o_orderkey::BIGINT AS object_id, [{center}] AS center, round({rmax!r}::DOUBLE * {h('o_orderkey::VARCHAR', 9)}, 9) AS radius FROM orders{where})"


SUPPLIERS = (
    "objs AS (SELECT s_suppkey::BIGINT AS object_id, [round((s_acctbal + 1000.0::DOUBLE) / 11000.0::DOUBLE, 9), "
    f"round({h('s_suppkey::VARCHAR', 3)}, 9), round({h('s_suppkey::VARCHAR', 4)}, 9)] AS center, round(0.1::DOUBLE * {h('s_suppkey::VARCHAR', 9)}, 9) AS radius FROM supplier)"
)
NATIONS = (
    f"objs AS (SELECT n_nationkey::BIGINT AS object_id, [round({h('n_nationkey::VARCHAR', 3)}, 9), round({h('n_nationkey::VARCHAR', 4)}, 9)] AS center, "
    f"round(0.3::DOUBLE * {h('n_nationkey::VARCHAR', 9)}, 9) AS radius FROM nation WHERE n_nationkey < 6)"
)


def samples(per: int = 20, d: int = 3) -> str:
    """Even samples of each ball of objs."""
    z = ", ".join(f"{normal('key', 100 + j, 200 + j)} AS z{j}" for j in range(d))
    size = "greatest(sqrt(" + " + ".join(f"z{j} * z{j}" for j in range(d)) + "), 1e-12::DOUBLE)"
    pos = ", ".join(f"round(center[{j + 1}] + z{j} / size * (radius * inside), 9)" for j in range(d))
    return (
        f"keyed AS (SELECT *, object_id::VARCHAR || '/' || sample_no::VARCHAR AS key FROM objs, range(1, {per + 1}) t(sample_no)), "
        f"drawn AS (SELECT *, {z}, pow({h('key', 300)}, {1.0 / d!r}::DOUBLE) AS inside FROM keyed), "
        f"sized AS (SELECT *, {size} AS size FROM drawn), "
        f"samples AS (SELECT object_id, sample_no, [{pos}] AS pos, {1.0 / per!r}::DOUBLE AS mass FROM sized)"
    )


def intervals(d: int = 3) -> str:
    return (
        f"ivs AS MATERIALIZED (SELECT query_id, k, object_id, center, radius, weights, {dot('center', 'weights', d)} - radius * {norm('weights', d)} AS s_lo, "
        f"{dot('center', 'weights', d)} + radius * {norm('weights', d)} AS s_hi FROM objs, prefs)"
    )


FLOORS = (
    "placed AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY s_lo DESC, object_id) AS place FROM ivs), "
    "floors AS MATERIALIZED (SELECT query_id, k, CASE WHEN count(*) >= k THEN min(s_lo) ELSE '-infinity'::DOUBLE END AS floor FROM placed WHERE place <= k GROUP BY query_id, k), "
    "cands AS MATERIALIZED (SELECT p.* FROM placed p JOIN floors f USING (query_id) WHERE p.s_hi > f.floor OR p.place <= p.k), "
    "least AS (SELECT query_id, min(s_lo) AS min_score FROM cands GROUP BY query_id), "
    "sup AS (SELECT i.* FROM ivs i JOIN least USING (query_id) WHERE i.s_hi >= min_score)"
)
PAIRS = (
    "pairs AS (SELECT c.query_id, c.object_id AS cand_id, o.object_id AS other_id, c.s_lo AS c_lo, c.s_hi AS c_hi, o.s_lo AS o_lo, o.s_hi AS o_hi, o.center, o.radius, o.weights "
    "FROM cands c JOIN sup o ON c.query_id = o.query_id AND c.object_id <> o.object_id AND o.s_hi >= c.s_lo)"
)
SCORES = f"scores AS (SELECT query_id, k, object_id, sample_no, mass, round({dot('pos', 'weights')}, 12) AS s FROM samples, prefs)"


def unit(k: int) -> str:
    return "[" + ", ".join(["1.0::DOUBLE"] + ["0.0::DOUBLE"] * (k - 1)) + "]"


def fold(values: str, k: int) -> str:
    """Count polynomial of a list of one-entry lists."""
    step = f"list_transform(range(1, {k + 1}), lambda j: acc[j] * (1 - x[1]) + (CASE WHEN j > 1 THEN acc[j - 1] ELSE 0.0::DOUBLE END) * x[1])"
    return f"list_reduce(list_concat([{unit(k)}], {values}), lambda acc, x: {step})"


def bound_fold(values: str, k: int, variant: str) -> str:
    """Lower then upper entries, 2k in all, from a list of [g_lo, g_hi]."""
    prev = lambda at: f"(CASE WHEN j > 1 THEN acc[{at} - 1] ELSE 0.0::DOUBLE END)"
    prev_hi = f"(CASE WHEN j > {k + 1} THEN acc[j - 1] ELSE 0.0::DOUBLE END)"
    if variant == "independent":
        lo, hi = f"acc[j] * (1 - x[2]) + {prev('j')} * x[1]", f"least(1.0::DOUBLE, acc[j] * (1 - x[1]) + {prev_hi} * x[2])"
    else:
        lo = f"least(acc[j] * (1 - x[1]) + {prev('j')} * x[1], acc[j] * (1 - x[2]) + {prev('j')} * x[2])"
        hi = f"least(1.0::DOUBLE, greatest(acc[j] * (1 - x[1]) + {prev_hi} * x[1], acc[j] * (1 - x[2]) + {prev_hi} * x[2]))"
    start = f"list_concat({unit(k)}, {unit(k)})"
    return f"list_reduce(list_concat([{start}], {values}), lambda acc, x: list_transform(range(1, {2 * k + 1}), lambda j: CASE WHEN j <= {k} THEN {lo} ELSE {hi} END))"


def ladder(n: int = 10) -> str:
    """rungs lists t (falling) and p (rising) for each preset and object of samples."""
    betas = ", ".join(f"{(i + 1) / n!r}::DOUBLE" for i in range(n))
    return (
        f"presets AS (SELECT query_id, weights, list_transform(weights, lambda x: CASE WHEN x = 0 THEN 0.0::DOUBLE ELSE sign(x) * greatest(floor(abs(x) * 10 + 0.5), 1) / 10.0::DOUBLE END) AS v FROM prefs), "
        f"pscores AS (SELECT query_id, object_id, round({dot('pos', 'v')}, 12) AS t, sum(mass) AS mass FROM samples, presets GROUP BY ALL), "
        "reached AS (SELECT query_id, object_id, t, least(sum(mass) OVER (PARTITION BY query_id, object_id ORDER BY t DESC), 1.0::DOUBLE) AS p FROM pscores), "
        f"rungs AS (SELECT query_id, object_id, beta, max(t) FILTER (WHERE p >= beta - 1e-9) AS t, min(p) FILTER (WHERE p >= beta - 1e-9) AS p FROM reached, unnest([{betas}]) b(beta) GROUP BY ALL)"
    )


def windows(mode: str) -> str:
    """pairs with fv_minus and fv_plus; needs pairs and presets."""
    low, high = "greatest(c_lo, o_lo)", "least(c_hi, o_hi)"
    axes = range(1, 4)
    if mode == "ball":
        base = f"{dot('v', 'center')} AS mid, {dot('v', 'weights')} / {norm('weights')} AS along, sqrt(greatest({dot('v', 'v')} - pow({dot('v', 'weights')} / {norm('weights')}, 2), 0.0::DOUBLE)) AS across, {norm('v')} AS vn, {norm('weights')} AS wn, {dot('weights', 'center')} AS wc"
        cut = lambda s: f"greatest(-radius, least(radius, ({s} - wc) / wn))"
        return (
            f"wbase AS (SELECT p.*, v, {base} FROM pairs p JOIN (SELECT query_id, v FROM presets) z USING (query_id)), "
            f"wcut AS (SELECT *, {cut(low)} AS a1, {cut(high)} AS a2, radius * along / greatest(vn, 1e-300::DOUBLE) AS free FROM wbase), "
            "win AS (SELECT *, CASE WHEN -free >= a1 THEN mid - radius * vn ELSE mid + a1 * along - sqrt(greatest(radius * radius - a1 * a1, 0.0::DOUBLE)) * across END AS fv_minus, "
            "CASE WHEN free <= a2 THEN mid + radius * vn ELSE mid + a2 * along + sqrt(greatest(radius * radius - a2 * a2, 0.0::DOUBLE)) * across END AS fv_plus FROM wcut)"
        )
    lo, hi = (lambda j, s: f"(center[{j}] - radius)"), (lambda j, s: f"(center[{j}] + radius)")
    if mode == "box_tight":
        rest = lambda j, side: " + ".join(f"weights[{i}] * (center[{i}] {side} radius)" for i in axes if i != j)
        lo = lambda j, s: f"greatest(center[{j}] - radius, ({s} - ({rest(j, '+')})) / weights[{j}])"
        hi = lambda j, s: f"greatest(least(center[{j}] + radius, ({s} - ({rest(j, '-')})) / weights[{j}]), greatest(center[{j}] - radius, ({s} - ({rest(j, '+')})) / weights[{j}]))"
    term = lambda f, s: f"{s} - (" + " + ".join(f"{f}((weights[{j}] - v[{j}]) * {lo(j, s)}, (weights[{j}] - v[{j}]) * {hi(j, s)})" for j in axes) + ")"
    return f"win AS (SELECT p.*, v, {term('greatest', low)} AS fv_minus, {term('least', high)} AS fv_plus FROM pairs p JOIN (SELECT query_id, v FROM presets) z USING (query_id))"


GBOUNDS = (
    "gb AS (SELECT w.query_id, cand_id, other_id, any_value(c_lo) AS c_lo, "
    "CASE WHEN any_value(o_lo) >= any_value(c_hi) THEN 1.0::DOUBLE ELSE coalesce(max(r.p) FILTER (WHERE r.t > fv_plus + 1e-12 * (1 + abs(fv_plus))), 0.0::DOUBLE) END AS raw_lo, "
    "CASE WHEN any_value(o_lo) >= any_value(c_hi) THEN 1.0::DOUBLE ELSE coalesce(min(r.p) FILTER (WHERE r.t <= fv_minus - 1e-12 * (1 + abs(fv_minus))), 1.0::DOUBLE) END AS g_hi "
    "FROM win w JOIN rungs r ON r.query_id = w.query_id AND r.object_id = w.other_id GROUP BY w.query_id, cand_id, other_id), "
    "g AS (SELECT *, least(raw_lo, g_hi) AS g_lo FROM gb)"
)


def above_all(k: int) -> str:
    """probs: pr of every object at every rank up to k, by comparing all samples with all."""
    return (
        "vs AS (SELECT a.query_id, a.object_id, a.sample_no, a.mass, b.object_id AS other_id, sum(CASE WHEN b.s >= a.s THEN b.mass ELSE 0.0::DOUBLE END) AS g "
        "FROM scores a JOIN scores b ON a.query_id = b.query_id AND a.object_id <> b.object_id GROUP BY ALL), "
        f"polys AS (SELECT query_id, object_id, sample_no, mass, {fold('list([least(g, 1.0::DOUBLE)] ORDER BY other_id)', k)} AS p FROM vs GROUP BY ALL), "
        f"probs AS (SELECT query_id, object_id, m::INTEGER AS m, sum(mass * p[m]) AS pr FROM polys, range(1, {k + 1}) t(m) GROUP BY ALL)"
    )


WINNERS = (
    "won AS (SELECT *, row_number() OVER (PARTITION BY query_id, m ORDER BY round(pr, 12) DESC, object_id) AS place FROM probs WHERE pr > 0) "
    "SELECT query_id, m, object_id, round(pr, 6) AS pr FROM won WHERE place = 1"
)


def from_points(points: str, centers: str, shrink: float, d: int) -> str:
    """objs and samples where samples are real rows: ``points`` selects object_id and x, ``centers`` object_id and center."""
    means = ", ".join(f"avg(x[{j}]) AS m{j}" for j in range(1, d + 1))
    dev = ", ".join(f"round({shrink!r}::DOUBLE * (x[{j}] - m{j}), 9)" for j in range(1, d + 1))
    pos = ", ".join(f"round(center[{j}] + dev[{j}], 9)" for j in range(1, d + 1))
    return (
        f"points AS MATERIALIZED ({points}), centers AS MATERIALIZED ({centers}), means AS MATERIALIZED (SELECT object_id, {means}, count(*) AS n FROM points GROUP BY object_id), "
        f"moved AS MATERIALIZED (SELECT object_id, [{dev}] AS dev, 1.0::DOUBLE / n AS mass FROM points JOIN means USING (object_id)), "
        f"objs AS MATERIALIZED (SELECT object_id, any_value(center) AS center, ceil(max({norm('dev', d)}) * 1e9::DOUBLE)::BIGINT / 1e9::DOUBLE AS radius FROM moved JOIN centers USING (object_id) GROUP BY object_id), "
        f"samples AS MATERIALIZED (SELECT object_id, row_number() OVER () AS sample_no, [{pos}] AS pos, mass FROM moved JOIN centers USING (object_id))"
    )


def above_support(k: int, d: int = 3) -> str:
    """probs: pr of every candidate against its query's support."""
    return (
        f"sscores AS MATERIALIZED (SELECT query_id, object_id, sample_no, mass, round({dot('pos', 'weights', d)}, 12) AS s FROM samples JOIN sup USING (object_id)), "
        "vs AS (SELECT a.query_id, a.object_id, a.sample_no, a.mass, b.object_id AS other_id, sum(CASE WHEN b.s >= a.s THEN b.mass ELSE 0.0::DOUBLE END) AS g "
        "FROM sscores a JOIN cands c ON a.query_id = c.query_id AND a.object_id = c.object_id JOIN sscores b ON a.query_id = b.query_id AND a.object_id <> b.object_id GROUP BY ALL), "
        f"polys AS (SELECT query_id, object_id, sample_no, mass, {fold('list([least(g, 1.0::DOUBLE)] ORDER BY other_id)', k)} AS p FROM vs GROUP BY ALL), "
        f"probs AS (SELECT query_id, object_id, m::INTEGER AS m, sum(mass * p[m]) AS pr FROM polys, range(1, {k + 1}) t(m) GROUP BY ALL)"
    )


def ball_tail(t: str) -> str:
    """The chance that a point of a 3-ball has a coordinate of at least t."""
    x = f"least(greatest({t}, -1.0::DOUBLE), 1.0::DOUBLE)"
    return f"((2 - 3 * {x} + {x} * {x} * {x}) / 4)"


def distinct_winners(k: int) -> str:
    """Ranks filled from the first on, each by the likeliest object that holds none before."""
    parts = []
    for m in range(1, k + 1):
        taken = " ".join(f"AND NOT EXISTS (SELECT 1 FROM d{i} WHERE d{i}.query_id = p.query_id AND d{i}.object_id = p.object_id)" for i in range(1, m))
        parts.append(f"d{m} AS (SELECT query_id, m, object_id, pr FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY round(pr, 12) DESC, object_id) AS place FROM probs p WHERE pr > 0 AND m = {m} {taken}) WHERE place = 1)")
    return ", ".join(parts) + " " + " UNION ALL ".join(f"SELECT query_id, m, object_id, round(pr, 6) AS pr FROM d{m}" for m in range(1, k + 1))
