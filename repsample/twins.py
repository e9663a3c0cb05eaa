"""SQL builders for the twins of the mining and reducing queries.

Items become whole numbers by the order of their names, item sets bit masks, counts lists; so a
twin can follow a miner over all levels and a sequential reducer row by row, as recursive queries.
"""

from __future__ import annotations

SEED = 7


def order_of(source: str = "w", seed: int = SEED, name: str = "d") -> str:
    """CTE d(tid, pos): the keyed order of a pair table's ids."""
    return f"{name} AS (SELECT tid, row_number() OVER (ORDER BY md5('{seed}:' || tid), tid) - 1 AS pos FROM (SELECT DISTINCT tid FROM {source}))"


def sets(name: str, pairs: str, least: str) -> str:
    """CTEs ending in {name}(itemset, k, n): every frequent set of the pair table, level by level.
    ``least`` is a scalar query; extensions that are not frequent go before the next level."""
    x = name
    return f"""{x}_items AS (SELECT item, row_number() OVER (ORDER BY item) - 1 AS code FROM {pairs} GROUP BY item HAVING count(*) >= ({least})),
        {x}_rows AS (SELECT p.tid, CAST(i.code AS INT) AS code FROM {pairs} AS p JOIN {x}_items AS i USING (item)),
        {x}_deep(tid, last, mask, k) AS (
            SELECT tid, code, CAST(1 AS HUGEINT) << code, 1 FROM {x}_rows
            UNION ALL SELECT tid, last, mask, k FROM (
                SELECT c.tid, r.code AS last, c.mask + (CAST(1 AS HUGEINT) << r.code) AS mask, c.k + 1 AS k,
                    count(*) OVER (PARTITION BY c.mask + (CAST(1 AS HUGEINT) << r.code)) AS n
                FROM {x}_deep AS c JOIN {x}_rows AS r ON r.tid = c.tid AND r.code > c.last) WHERE n >= ({least})),
        {x}_names AS (SELECT list(item ORDER BY code) AS names FROM {x}_items),
        {x} AS (SELECT array_to_string(list_transform(list_filter(range(len(names)), lambda b: (mask >> CAST(b AS INT)) % 2 = 1), lambda b: names[b + 1]), '|') AS itemset, k, n
            FROM (SELECT mask, any_value(k) AS k, count(*) AS n FROM {x}_deep GROUP BY mask), {x}_names)"""


def least(p: str, size: str) -> str:
    return f"SELECT CAST(ceil({p} * {size}) AS BIGINT)"


def reducer(pairs: str, name: str, dist: str, k: int | None, p: str = "0", base: str = "0.3", final: str = "0.05", shards: int = 1, mindist: bool = False) -> str:
    """CTEs over w and d ending in r: the sequential grouped reducer, a row for each change (and
    for each group that auxiliary trimming leaves alone, with pos -1).

    z holds m and n; b the baskets as lists of item numbers; s the size, counts and list of the
    running pass of each shard."""
    sign = -1 if name == "trim" else 1
    shard = f"CAST('0x' || substr(md5('shard:' || tid), 1, 7) AS INT) % {shards}" if shards > 1 else "0"
    gap = "({m} * {c} - {s} * e.base[i])".replace("{m}", "e.m").replace("{s}", f"(e.size + ({sign}))")
    now, then = gap.replace("{c}", "e.counts[i]"), gap.replace("{c}", f"(e.counts[i] + ({sign}) * CAST(list_contains(b.items, i) AS INT))")
    every = "range(1, len(e.base) + 1)"
    limit = lambda size: f"(({size} * {int(round(float(p) * 10000))} + 9999) // 10000)"
    if dist == "d2":
        score = f"list_sum(list_transform(b.items, lambda i: e.m + 2 * ({sign}) * {now}))"
    elif dist == "d3":
        score = f"list_sum(list_transform(b.items, lambda i: abs({now} + ({sign}) * e.m) - abs({now})))"
    elif dist == "d4":
        score = f"list_max(list_transform({every}, lambda i: abs({then})))"
    else:
        kept = f"(e.counts[i] + ({sign}) * CAST(list_contains(b.items, i) AS INT) >= {limit(f'(e.size + ({sign}))')} AND e.size + ({sign}) > 0)"
        real = f"(e.base[i] >= {limit('e.m')})"
        score = f"list_sum(list_transform({every}, lambda i: CAST({kept} <> {real} AS INT))) / CAST(greatest(list_sum(list_transform({every}, lambda i: CAST({kept} AS INT) + CAST({real} AS INT))), 1) AS DOUBLE)"
    step = str(k) if k else "greatest(len(e.live), 1)"
    done = "e.size > e.target" if name == "trim" else "e.size < e.target"
    count = f"list_transform(x.counts, lambda c, i: c + ({sign}) * CAST(list_contains(x.items, i) AS INT))"
    if mindist:
        # a removal in the auxiliary passes must not raise D2; fractions of whole numbers
        far = lambda c, s: f"list_sum(list_transform({c}, lambda c, i: CAST((x.m * c - {s} * x.base[i]) AS HUGEINT) * (x.m * c - {s} * x.base[i])))"
        less = f"{far(count, '(x.size - 1)')} * (CAST(x.size AS HUGEINT) * x.size) <= {far('x.counts', 'x.size')} * (CAST(x.size - 1 AS HUGEINT) * (x.size - 1))"
        take, ends = f"(x.size > x.target OR {less})", "OR (y.take AND y.size - 1 = y.target)"
        done = "NOT e.over AND e.size > 1"
    else:
        take, ends = "true", ""
    last = f"((y.at + 1) * {step.replace('e.', 'y.')} >= len(y.live) {ends})"
    return f"""z AS (SELECT CAST(floor({base} * count(*) + 1e-9) AS BIGINT) AS m, CAST(floor({final} * count(*) + 1e-9) AS BIGINT) AS n FROM d),
        o AS (SELECT item, row_number() OVER (ORDER BY item) AS code, count(*) AS n FROM {pairs} JOIN d USING (tid), z WHERE pos < m GROUP BY item),
        b AS MATERIALIZED (SELECT tid, pos, {shard} AS shard, list(code ORDER BY code) AS items FROM {pairs} JOIN d USING (tid) JOIN o USING (item), z WHERE pos < m GROUP BY tid, pos),
        g AS (SELECT list(n ORDER BY code) AS base FROM o),
        own AS (SELECT shard, code, count(*) AS n FROM (SELECT shard, unnest(items) AS code FROM b) GROUP BY shard, code),
        c AS (SELECT shard, list(coalesce(own.n, 0) ORDER BY code) AS counts FROM (SELECT DISTINCT shard FROM b) CROSS JOIN (SELECT code FROM o) LEFT JOIN own USING (shard, code) GROUP BY shard),
        r AS (SELECT shard, 0::BIGINT AS step, lives.live, 0::BIGINT AS at, 1 AS stage, []::BIGINT[] AS gone, {'c.counts' if sign < 0 else 'list_transform(c.counts, lambda c: 0::BIGINT)'} AS counts, base, m,
                {'len(lives.live)' if sign < 0 else '0::BIGINT'} AS size, greatest(1, CAST(round(n * len(lives.live) / CAST(m AS DOUBLE)) AS BIGINT)) AS target, 0::BIGINT AS evals, -1::BIGINT AS pos, 0 AS stage_of, 0::BIGINT AS group_of, false AS moved, false AS over
            FROM z, g, c JOIN (SELECT shard, list(pos ORDER BY pos) AS live FROM b GROUP BY shard) AS lives USING (shard)
            UNION ALL
            SELECT shard, step + 1, CASE WHEN {last} THEN list_filter(y.live, lambda p: NOT list_contains(y.gone_now, p)) ELSE y.live END, CASE WHEN {last} THEN 0 ELSE y.at + 1 END,
                y.stage + CAST({last} AS INT), CASE WHEN {last} THEN [] ELSE y.gone_now END, CASE WHEN y.take THEN y.counts_then ELSE y.counts END, base, m, CASE WHEN y.take THEN y.size + ({sign}) ELSE y.size END, target,
                y.evals, CASE WHEN y.take THEN y.pos ELSE -1 END, y.stage, y.at, CASE WHEN {last} THEN false ELSE y.moved OR y.take END, {last} AND NOT (y.moved OR y.take)
            FROM (SELECT x.*, {count} AS counts_then, {take} AS take, CASE WHEN {take} THEN list_append(x.gone, x.pos) ELSE x.gone END AS gone_now
                FROM (SELECT e.shard, e.step, any_value(e.live) AS live, any_value(e.at) AS at, any_value(e.stage) AS stage, any_value(e.gone) AS gone, any_value(e.counts) AS counts, any_value(e.base) AS base, any_value(e.m) AS m, any_value(e.size) AS size,
                        any_value(e.target) AS target, any_value(e.evals) + count(*) AS evals, any_value(e.moved) AS moved, arg_min(b.pos, ROW({score}, b.pos)) AS pos, arg_min(b.items, ROW({score}, b.pos)) AS items
                    FROM (SELECT e.*, unnest(list_slice(e.live, e.at * {step} + 1, e.at * {step} + {step})) AS p FROM r AS e WHERE {done}) AS e JOIN b ON b.pos = e.p GROUP BY e.shard, e.step) AS x) AS y)"""
