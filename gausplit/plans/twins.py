"""SQL text of whole runs: rounds of the split, bound rounds, criteria over a sweep; loops are unrolled."""

from __future__ import annotations

from gausplit.functions.normal import critical_value, tail_sql

M64 = 1 << 64


def xs(dims: int, prefix: str = "x", of: str = "") -> str:
    return ", ".join(f"{of}{prefix}{j}" for j in range(dims))


def d2(dims: int, a: str = "p", b: str = "c") -> str:
    return " + ".join(f"({a}.x{j} - {b}.x{j}) * ({a}.x{j} - {b}.x{j})" for j in range(dims))


def nearest(dims: int, centers: str, points: str = "p") -> str:
    """Every point with the smallest cid among its nearest centers."""
    return f"SELECT p.*, c.cid FROM {points} p CROSS JOIN {centers} c QUALIFY row_number() OVER (PARTITION BY p.id ORDER BY {d2(dims)}, c.cid) = 1"


def id_hash(seed: int) -> str:
    """The kernels' 63-bit hash of id (see kernels.hash_ids), in 128-bit arithmetic."""
    x = f"CAST((CAST(id AS UHUGEINT) + {(seed * 0x9E3779B97F4A7C15 + 0x632BE59BD9B4E019) % M64}::UHUGEINT) % {M64}::UHUGEINT AS UBIGINT)"
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = f"(SELECT CAST((CAST(xor(v, v >> {shift}) AS UHUGEINT) * {factor}::UHUGEINT) % {M64}::UHUGEINT AS UBIGINT) FROM (SELECT {x} AS v))"
    return f"(SELECT xor(v, v >> 31) >> 1 FROM (SELECT {x} AS v))"


def bound_hash(seed: int) -> str:
    return f"CAST('0x' || substr(md5(concat_ws('|', CAST(id AS VARCHAR), 'pick{seed}')), 1, 12) AS BIGINT)"


def statistic(source: str, group: str, value: str) -> str:
    """({group}, n, a2_star) of each group."""
    q, lnq = tail_sql("a")
    return f"""SELECT {group}, n, (-n - s / n) * (1 + 4.0e0 / n - 25.0e0 / (n * n)) AS a2_star FROM (
SELECT {group}, max(n) AS n, sum((2 * i - 1) * CASE WHEN z < 0 THEN lq ELSE ln(1 - q) END + (2 * (n - i) + 1) * CASE WHEN z < 0 THEN ln(1 - q) ELSE lq END) AS s FROM (
SELECT *, {q} AS q, {lnq} AS lq FROM (SELECT *, abs(z) AS a FROM (SELECT {group}, ({value} - avg({value}) OVER w) / nullif(stddev_samp({value}) OVER w, 0) AS z,
count(*) OVER w AS n, row_number() OVER (PARTITION BY {group} ORDER BY {value}) AS i FROM ({source}) WINDOW w AS (PARTITION BY {group})))) GROUP BY {group})"""


def split_ctes(source: str, dims: int, rounds: int, seeds: str, passes: int = 3, alpha: float = 1e-4, bound: bool = False) -> list[str]:
    """CTEs of a run with the test by cluster: history rows h1..hN, and what is open (o) and found (f) after each round."""
    crit, x = critical_value(alpha), xs(dims)
    both = ", ".join(f"(a.x{j} + b.x{j}) / 2 AS x{j}" for j in range(dims))
    out = [f"p AS MATERIALIZED (SELECT id, {x} FROM ({source}))", f"s AS MATERIALIZED ({seeds})"]
    out.append(f"o0 AS (SELECT 1 AS cid, {both}, {', '.join(f'a.x{j} AS a{j}, b.x{j} AS b{j}' for j in range(dims))} FROM s a, s b WHERE a.cid = 1 AND b.cid = 2)")
    out.append(f"f0 AS (SELECT cid, {x} FROM o0 WHERE false)")
    if bound:
        out.append("m0 AS (SELECT id, 1 AS own FROM p)")
    base = "2"
    for r in range(1, rounds + 1):
        o, f = f"o{r - 1}", f"f{r - 1}"
        out.append(f"k{r} AS MATERIALIZED (SELECT *, {base} + 2 * (row_number() OVER (ORDER BY cid) - 1) AS ka FROM {o})")
        kids = f"SELECT ka AS cid, false AS found, {', '.join(f'a{j} AS x{j}' for j in range(dims))} FROM k{r} UNION ALL SELECT ka + 1, false, {xs(dims, 'b')} FROM k{r} UNION ALL SELECT cid, true, {x} FROM {f}"
        out.append(f"c{r}_0 AS MATERIALIZED ({kids})")
        for i in range(passes):
            if bound:
                own = f"""SELECT p.*, m.own, c.cid FROM p JOIN m{r - 1} m ON p.id = m.id JOIN k{r} k ON k.cid = m.own JOIN c{r}_{i} c ON c.cid IN (k.ka, k.ka + 1)
QUALIFY row_number() OVER (PARTITION BY p.id ORDER BY {d2(dims)}, c.cid) = 1 UNION ALL SELECT p.*, m.own, m.own FROM p JOIN m{r - 1} m ON p.id = m.id WHERE m.own NOT IN (SELECT cid FROM k{r})"""
            else:
                own = nearest(dims, f"c{r}_{i}")
            out.append(f"a{r}_{i} AS MATERIALIZED ({own})")
            moved = ", ".join(f"CASE WHEN c.found THEN c.x{j} ELSE coalesce(g.x{j}, c.x{j}) END AS x{j}" for j in range(dims))
            avgs = ", ".join(f"avg(x{j}) AS x{j}" for j in range(dims))
            out.append(f"c{r}_{i + 1} AS MATERIALIZED (SELECT c.cid, c.found, {moved}, coalesce(g.n, 0) AS n FROM c{r}_{i} c LEFT JOIN (SELECT cid, {avgs}, count(*) AS n FROM a{r}_{i} GROUP BY cid) g ON c.cid = g.cid)")
        last, c = f"a{r}_{passes - 1}", f"c{r}_{passes}"
        h = bound_hash(r) if bound else id_hash(r)
        first = lambda half: ", ".join(f"arg_min(x{j}, h) FILTER (h % 2 = {half}) AS {'ab'[half]}{j}" for j in range(dims))
        out.append(f"q{r} AS MATERIALIZED (SELECT cid, {first(0)}, {first(1)} FROM (SELECT *, {h} AS h FROM {last}) GROUP BY cid)")
        at = ", ".join(f"a.x{j} AS u{j}, b.x{j} AS v{j}" for j in range(dims))
        own = ", ".join((f"(a.n * a.x{j} + b.n * b.x{j}) / (a.n + b.n)" if r == 1 else f"k.x{j}") + f" AS x{j}" for j in range(dims))
        out.append(f"t{r} AS MATERIALIZED (SELECT k.cid, k.ka, {own}, a.n AS na, b.n AS nb, {at} FROM k{r} k JOIN {c} a ON a.cid = k.ka JOIN {c} b ON b.cid = k.ka + 1)")
        if bound:
            mine = f"SELECT p.*, m.own AS cid FROM p JOIN m{r - 1} m ON p.id = m.id"
        else:
            mine = nearest(dims, f"(SELECT cid, {x} FROM t{r} UNION ALL SELECT cid, {x} FROM {f})")
        dot = " + ".join(f"e.x{j} * (t.u{j} - t.v{j})" for j in range(dims))
        apart = " OR ".join(f"t.u{j} <> t.v{j}" for j in range(dims))
        out.append(f"e{r} AS MATERIALIZED ({mine})")
        out.append(f"d{r} AS MATERIALIZED ({statistic(f'SELECT t.cid, {dot} AS v FROM e{r} e JOIN t{r} t ON e.cid = t.cid WHERE {apart}', 'cid', 'v')})")
        out.append(f"v{r} AS MATERIALIZED (SELECT t.*, d.a2_star, coalesce(d.n >= 20 AND d.a2_star > {crit}e0 AND na > 0 AND nb > 0, false) AS split FROM t{r} t LEFT JOIN d{r} d ON t.cid = d.cid)")
        cols = lambda p: ", ".join(f"{p}{j} AS x{j}" for j in range(dims))
        out.append(f"""h{r} AS (SELECT {r} AS round, cid, 0 AS parent_cid, 'parent' AS role, {x}, na + nb AS n, a2_star, CASE WHEN split THEN 'split' ELSE 'keep' END AS decision FROM v{r}
UNION ALL SELECT {r}, ka, cid, 'child', {cols('u')}, na, NULL, CASE WHEN split THEN 'open' ELSE 'drop' END FROM v{r} UNION ALL SELECT {r}, ka + 1, cid, 'child', {cols('v')}, nb, NULL, CASE WHEN split THEN 'open' ELSE 'drop' END FROM v{r})""")
        two = f"q.a0 IS NOT NULL AND q.b0 IS NOT NULL AND ({' OR '.join(f'q.a{j} <> q.b{j}' for j in range(dims))})"
        out.append(f"n{r} AS MATERIALIZED (SELECT c.cid, {xs(dims, of='c.')}, {xs(dims, 'a', 'q.')}, {xs(dims, 'b', 'q.')}, coalesce({two}, false) AS able FROM {c} c JOIN v{r} v ON v.split AND c.cid IN (v.ka, v.ka + 1) LEFT JOIN q{r} q ON q.cid = c.cid)")
        out.append(f"o{r} AS MATERIALIZED (SELECT cid, {x}, {xs(dims, 'a')}, {xs(dims, 'b')} FROM n{r} WHERE able)")
        out.append(f"f{r} AS MATERIALIZED (SELECT cid, {x} FROM {f} UNION ALL SELECT cid, {x} FROM v{r} WHERE NOT split UNION ALL SELECT cid, {x} FROM n{r} WHERE NOT able)")
        if bound:
            out.append(f"m{r} AS MATERIALIZED (SELECT l.id, CASE WHEN v.split THEN l.cid ELSE l.own END AS own FROM {last} l LEFT JOIN v{r} v ON v.cid = l.own)")
        base = f"{base} + 2 * (SELECT count(*) FROM k{r})"
    return out


def history_sql(source: str, dims: int, rounds: int, seeds: str, **o) -> str:
    cols = ", ".join(f"round(x{j}, 6) AS x{j}" for j in range(dims))
    rows = " UNION ALL ".join(f"SELECT * FROM h{r}" for r in range(1, rounds + 1))
    return f"""WITH {', '.join(split_ctes(source, dims, rounds, seeds, **o))}
SELECT CAST(round AS INTEGER) AS round, CAST(cid AS BIGINT) AS cid, CAST(parent_cid AS BIGINT) AS parent_cid, role, {cols}, CAST(n AS BIGINT) AS n, round(a2_star, 6) AS a2_star, decision FROM ({rows})"""


def centers_sql(source: str, dims: int, rounds: int, seeds: str, **o) -> str:
    cols = ", ".join(f"round(x{j}, 6) AS x{j}" for j in range(dims))
    return f"WITH {', '.join(split_ctes(source, dims, rounds, seeds, **o))} SELECT CAST(cid AS BIGINT) AS cid, {cols} FROM (SELECT cid, {xs(dims)} FROM f{rounds} UNION ALL SELECT cid, {xs(dims)} FROM o{rounds})"


def criteria_sql(source: str, ks: list[int], dims: int, seeds: str) -> str:
    """(criterion, k, score) over untrained centers: for each k the first k seeds."""
    gap = f"sqrt({d2(dims, 'a', 'b')})"
    per = []
    for k in ks:
        per.append(f"""SELECT {k} AS k, cid, count(*) AS n, sum(sqrt(d1)) AS d, sum(d1) AS d2, sum(CASE WHEN second > 0 THEN (second - sqrt(d1)) / second ELSE 0 END) AS sil, sqrt(max(d1)) AS radius FROM (
SELECT arg_min(c.cid, {d2(dims)}) AS cid, min({d2(dims)}) AS d1, sqrt(list_sort(list({d2(dims)}))[2]) AS second FROM p CROSS JOIN s c WHERE c.cid <= {k} GROUP BY p.id) GROUP BY cid""")
    parts = {
        "elbow": "SELECT k, (1 - (k - k0) / CAST(k1 - k0 AS DOUBLE) - (w - w1) / (w0 - w1)) / sqrt(2.0e0) AS score FROM w, (SELECT min(k) AS k0, max(k) AS k1, arg_min(w, k) AS w0, arg_max(w, k) AS w1 FROM w)",
        "drop": "SELECT k, (before - w) / before AS score FROM (SELECT *, lag(w) OVER (ORDER BY k) AS before FROM w) WHERE before IS NOT NULL",
        "calinski_harabasz": f"SELECT k, (b / (k - 1)) / (w / (n - k)) AS score FROM w JOIN (SELECT k, sum(g.n * ({' + '.join(f'(s.x{j} - m.x{j}) * (s.x{j} - m.x{j})' for j in range(dims))})) AS b FROM g JOIN s USING (cid), (SELECT {', '.join(f'sum(g.n * s.x{j}) / sum(g.n) AS x{j}' for j in range(dims))} FROM g JOIN s USING (cid) WHERE k = {ks[-1]}) m GROUP BY k) USING (k)",
        "davies_bouldin": "SELECT k, -avg(worst) AS score FROM (SELECT k, i, max((s1 + s2) / gap) AS worst FROM pair GROUP BY k, i) GROUP BY k",
        "silhouette": "SELECT k, sum(sil) / sum(n) AS score FROM g GROUP BY k",
        "dunn": "SELECT k, min(gap) / max(r) AS score FROM pair GROUP BY k",
        "jump": f"SELECT k, y - before AS score FROM (SELECT k, y, lag(y) OVER (ORDER BY k) AS before FROM (SELECT k, pow(w / (n * {dims}), -{dims} / 2.0e0) AS y FROM w)) WHERE before IS NOT NULL",
    }
    fit = f"(SELECT k, n, l - n * {dims} / 2.0e0 * ln(2 * pi() * w / ({dims} * (n - k))) - {dims} * (n - k) / 2.0e0 AS ll FROM w JOIN (SELECT k, sum(g.n * ln(CAST(g.n AS DOUBLE) / w.n)) AS l FROM g JOIN w USING (k) GROUP BY k) USING (k))"
    parts["bic"] = f"SELECT k, ll - (k * {dims} + k) / 2.0e0 * ln(n) AS score FROM {fit}"
    parts["aic"] = f"SELECT k, ll - (k * {dims} + k) AS score FROM {fit}"
    rows = " UNION ALL ".join(f"SELECT '{name}' AS criterion, CAST(k AS INTEGER) AS k, CAST(score AS DOUBLE) AS score FROM ({text})" for name, text in parts.items())
    return f"""WITH p AS MATERIALIZED ({source}), s AS MATERIALIZED ({seeds}), g AS MATERIALIZED ({' UNION ALL '.join(per)}),
w AS MATERIALIZED (SELECT k, sum(d2) AS w, CAST(sum(n) AS BIGINT) AS n FROM g GROUP BY k),
pair AS (SELECT x.k, x.cid AS i, x.d / x.n AS s1, y.d / y.n AS s2, greatest(x.radius, y.radius) AS r, {gap} AS gap FROM g x JOIN g y ON x.k = y.k AND x.cid <> y.cid JOIN s a ON a.cid = x.cid JOIN s b ON b.cid = y.cid)
SELECT criterion, k, round(score, 6) AS score FROM ({rows})"""
