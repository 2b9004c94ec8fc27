"""DuckDB twins of the series views, the clustering and the gossip, on the same seeded uniforms."""

from __future__ import annotations

from private_series.gossip.rounds import LEAST_BUCKETS
from private_series.prng import u01_sql
from private_series.sources.views import GROWTH_DAYS, GROWTH_SCALE, GROWTH_START, PRICE_SCALE, PROFILE_SCALE

POINTS = f"""SELECT concat_ws('-', l_orderkey, l_partkey, l_suppkey, l_linenumber, CAST(l_quantity AS INT), CAST(round(l_extendedprice * 100) AS BIGINT)) AS series_id,
  [l_quantity / 50, l_extendedprice / {PRICE_SCALE}::DOUBLE] AS v FROM lineitem"""

PROFILE = f"""SELECT series_id, list_transform(range(0, 24), lambda j: greatest(0.0::DOUBLE, least(1.0::DOUBLE, (list_sum(list_transform(range(-2, 3), lambda o: h[((j + o + 24) % 24 + 1)::INT])) / 5) / {PROFILE_SCALE}::DOUBLE))) AS v
FROM (SELECT user_id || ':' || CAST(ts AS DATE) AS series_id, [{", ".join(f"coalesce(sum(CASE WHEN hour(ts) = {j} THEN value END), 0.0::DOUBLE)" for j in range(24))}] AS h FROM events GROUP BY user_id, CAST(ts AS DATE))"""

GROWTH = f"""SELECT series_id, list_transform(range(1, 21), lambda j: greatest(0.0::DOUBLE, least(1.0::DOUBLE, list_sum(h[1:j]) / {GROWTH_SCALE}::DOUBLE))) AS v
FROM (SELECT CAST(l_partkey AS VARCHAR) AS series_id, [{", ".join(f"coalesce(sum(CASE WHEN b = {j} THEN l_quantity END), 0.0::DOUBLE)" for j in range(20))}] AS h
  FROM (SELECT *, least(19, floor(date_diff('day', DATE '{GROWTH_START}', CAST(l_shipdate AS DATE)) * 20.0 / {GROWTH_DAYS})::INT) AS b FROM lineitem) GROUP BY l_partkey)"""

VECTORS = "SELECT CAST(vec_id AS VARCHAR) AS series_id, list_transform(embedding, lambda x: (x::DOUBLE + 1) / 2) AS v FROM embeddings"


def long_rows(view: str) -> str:
    return f"SELECT series_id, dim::INT AS dim, round(v[dim + 1], 6) AS value FROM ({view}), LATERAL (SELECT unnest(range(0, len(v))) AS dim)"


def kmeans(view: str, n: int, k: int, iterations: int, eps: list[float] | None = None, seed: int = 42, w: int = 0, key: str = "noise", churn: float = 0.0, final: str = "trace", start: str | None = None) -> str:
    """Unrolled iterations: assignment, totals, (noisy) means, the next centroids."""
    parts = [
        f"s AS MATERIALIZED ({view})",
        start or f"c0 AS (SELECT (row_number() OVER (ORDER BY md5('{seed}:' || series_id)) - 1)::INT AS cid, v FROM s QUALIFY cid < {k})",
    ]
    traces = []
    for i in range(1, iterations + 1):
        live = f"SELECT * FROM s WHERE {u01_sql(f"'{seed}:{i}:' || series_id")} >= {churn}" if churn else "SELECT * FROM s"
        parts.append(f"a{i} AS MATERIALIZED (SELECT series_id, any_value(s.v) AS v, arg_min(cid, (list_sum(list_transform(range(1, {n + 1}), lambda j: (s.v[j] - c.v[j]) * (s.v[j] - c.v[j]))), cid)) AS cid FROM ({live}) s CROSS JOIN c{i - 1} c GROUP BY series_id)")
        sums = ", ".join(f"sum(v[{j + 1}])" for j in range(n))
        parts.append(f"t{i} AS MATERIALIZED (SELECT cid, count(*)::DOUBLE AS cnt, sum(list_sum(list_transform(v, lambda x: x * x))) AS q, [{sums}] AS sm FROM a{i} GROUP BY cid)")
        if eps:
            b = (n + 1) / eps[i - 1]
            lap = lambda j: f"(SELECT -{b!r}::DOUBLE * sign(u - 0.5) * ln(1 - 2 * abs(u - 0.5)) FROM (SELECT {u01_sql(f"'{key}:{i}:' || cid || ':' || {j}")} AS u))"  # noqa: B023, E731
            noisy, size = f"[{', '.join(f'sm[{j + 1}] + {lap(j)}' for j in range(n))}]", f"cnt + {lap(n)}"
        else:
            noisy, size = "sm", "cnt"
        zeros = f"[{', '.join(['0.0::DOUBLE'] * n)}]"
        # with noise, clusters that no series joined are released like any other
        source = f"(SELECT c.cid, coalesce(cnt, 0.0::DOUBLE) AS cnt, coalesce(q, 0.0::DOUBLE) AS q, coalesce(sm, {zeros}) AS sm FROM c{i - 1} c LEFT JOIN t{i} t USING (cid))" if eps else f"t{i}"
        parts.append(f"y{i} AS MATERIALIZED (SELECT cid, cnt, q, sm, {noisy} AS ns, {size} AS nc FROM {source})")
        mean = f"list_transform(ns, lambda x: x / nc)"
        if w:
            mean = f"list_transform(range(0, {n}), lambda j: list_sum(list_transform(range(-{w // 2}, {w // 2 + 1}), lambda o: ns[((j + o + {n}) % {n} + 1)::INT])) / {w + 1} / nc)"
        parts.append(f"c{i} AS MATERIALIZED (SELECT cid, {mean} AS v FROM y{i} WHERE nc > 0)")
        norm = "list_sum(list_transform(range(1, len(sm) + 1), lambda j: sm[j] * sm[j]))"
        traces.append(
            f"SELECT {i} AS iteration, (SELECT count(*)::INT FROM t{i}) AS n_centroids, (SELECT round(sum(q - {norm} / cnt) / sum(cnt), 6) FROM t{i}) AS pre_inertia, "
            f"(SELECT round(sum(q - 2 * list_sum(list_transform(range(1, {n + 1}), lambda j: sm[j] * c.v[j])) + cnt * list_sum(list_transform(c.v, lambda x: x * x))) / sum(cnt), 6) FROM y{i} JOIN c{i} c USING (cid) WHERE cnt > 0) AS post_inertia"
        )
    end = " UNION ALL ".join(traces) if final == "trace" else final
    return f"WITH {', '.join(parts)} {end}"


def gossip(table: str, key: str, rounds: int, kind: str, seed: int = 42, churn: float = 0.0, tau: int = 8, buckets: int = LEAST_BUCKETS) -> str:
    """Rounds over a seeded matching inside hash buckets of all participants."""
    start = {
        "sum": "1.0::DOUBLE AS sigma, (CASE WHEN {k} = (SELECT min({k}) FROM {t}) THEN 1.0 ELSE 0.0 END)::DOUBLE AS omega, 0 AS n",
        "deferred": "1.0::DOUBLE AS sigma, (CASE WHEN {k} = (SELECT min({k}) FROM {t}) THEN 1.0 ELSE 0.0 END)::DOUBLE AS omega, 0 AS n",
        "spread": "{k}::BIGINT AS best",
        "open": "({k} % 97)::INT AS share_id, []::INT[] AS opened",
        "late": "({k} % 5)::INT AS iteration, ({k} % 5 * 10)::BIGINT AS version",
    }[kind].format(k=key, t=table)
    parts = [f"g0 AS (SELECT {key}::BIGINT AS participant_id, {start}, 0::BIGINT AS msgs FROM {table})"]
    for r in range(1, rounds + 1):
        tag = f"md5('{seed}:{r}:' || participant_id)"
        away = u01_sql(f"'away:{seed}:{r}:' || participant_id")
        bucket = f"CASE WHEN {away} >= {churn} THEN ('0x' || substr({tag}, 14, 8))::BIGINT % {buckets} END"
        parts.append(f"m{r} AS MATERIALIZED (SELECT * EXCLUDE (rn, cnt), CASE WHEN bkt IS NOT NULL AND ((rn - 1) // 2) < (cnt // 2) THEN (rn - 1) // 2 END AS pair FROM (SELECT *, row_number() OVER (PARTITION BY bkt ORDER BY {tag}, participant_id) AS rn, count(*) OVER (PARTITION BY bkt) AS cnt FROM (SELECT *, {bucket} AS bkt FROM g{r - 1})))")
        w = "OVER (PARTITION BY bkt, pair)"
        pick = lambda name, e: f"CASE WHEN pair IS NULL THEN {name} ELSE {e} END AS {name}"
        msgs = pick("msgs", "msgs + 1")
        if kind == "sum":
            cols = f"{pick('sigma', f'avg(sigma) {w}')}, {pick('omega', f'avg(omega) {w}')}, n"
        elif kind == "deferred":
            lift = "pow(2.0, n_top - n)"
            parts.append(f"l{r} AS (SELECT *, max(n) {w} AS n_top FROM m{r})")
            cols = f"{pick('sigma', f'sum(sigma * {lift}) {w}')}, {pick('omega', f'sum(omega * {lift}) {w}')}, {pick('n', 'n_top + 1')}"
        elif kind == "spread":
            cols = pick("best", f"min(best) {w}")
        elif kind == "late":
            cols = f"{pick('iteration', f'max(iteration) {w}')}, {pick('version', f'arg_max(version, iteration) {w}')}"
        else:
            parts.append(f"l{r} AS (SELECT *, first_value(opened) OVER (PARTITION BY bkt, pair ORDER BY len(opened) DESC, opened DESC ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS top, list(share_id) {w} AS pair_shares FROM m{r})")
            cols = "share_id, " + pick("opened", f"CASE WHEN len(opened) >= {tau} THEN opened ELSE list_sort(CASE WHEN len(top) >= {tau} THEN top ELSE list_distinct(list_concat(top, pair_shares)) END) END")
        parts.append(f"g{r} AS MATERIALIZED (SELECT participant_id, {cols}, {msgs} FROM {'l' if kind in ('deferred', 'open') else 'm'}{r})")
    out = {"sum": "round(sigma, 6) AS sigma, round(omega, 6) AS omega", "deferred": "round(sigma, 6) AS sigma, round(omega, 6) AS omega, n", "spread": "best", "open": "len(opened)::INT AS n_opened", "late": "iteration, version"}[kind]
    return f"WITH {', '.join(parts)} SELECT participant_id, {out}, msgs FROM g{rounds}"
