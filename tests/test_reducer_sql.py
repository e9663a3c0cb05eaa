"""The sequential reducers against recursive SQL, on a base sample of 60 baskets (30 kept, groups of 5),
and the registered queries over the whole workload."""

import math

import pytest
from pyspark.sql import functions as F

from repsample import catalog
from repsample.catalog_methods import SEED, W3, ranked, w3
from repsample.operators import measures, reduce
from repsample.operators.baselines import size_of
from repsample.plans import pipelines
from tests.test_queries import rows

M, N, K, P1 = 60, 30, 5, "0.15"


def _recursive(reducer: str, dist: str, k: int, name: str, mindist: bool = False) -> str:
    """The sequential grouped reducer as a recursive query: state is the changed positions, the list
    of the current pass, and the next group."""
    sign = -1 if reducer == "trim" else 1
    kept = "NOT list_contains(r.done, b.pos)" if sign < 0 else "list_contains(r.done, b.pos)"
    size = f"({M} - len(r.done) - 1)" if sign < 0 else "(len(r.done) + 1)"
    now = f"(SELECT count(*) FROM b WHERE b.item = i.item AND {kept})"
    if dist == "d2":
        score = f"(SELECT coalesce(sum({M} + 2 * ({sign}) * ({M} * {now} - {size} * i.n)), 0) FROM b AS t JOIN i ON i.item = t.item WHERE t.pos = g.pos)"
    else:
        gap = "abs({m} * {after} - {size} * i.n)"
        after = f"({now} + ({sign}) * CAST(EXISTS (SELECT 1 FROM b AS t WHERE t.pos = g.pos AND t.item = i.item) AS INT))"
        gap = gap.format(m=M, after=after, size=size)
        is_in, base_in = f"({after} >= ceil({P1} * {size}))", f"(i.n >= ceil({P1} * {M}))"
        score = f"(SELECT sum(CAST({is_in} <> {base_in} AS INT)) / CAST(greatest(sum(CAST({is_in} AS INT) + CAST({base_in} AS INT)), 1) AS DOUBLE) FROM i)"
        if dist != "d1":
            score = f"(SELECT {'sum' if dist == 'd3' else 'max'}({gap}) FROM i)"
    pick = f"(SELECT g.pos FROM (SELECT unnest(list_slice(r.pass, r.at * {k} + 1, r.at * {k} + {k})) AS pos) AS g ORDER BY {score}, g.pos LIMIT 1)"
    left = "list_filter(x.pass, lambda p: NOT list_contains(list_append(x.done, x.pos), p))"
    return f"""WITH RECURSIVE {ranked(W3)}, b AS (SELECT pos, item FROM w JOIN d USING (tid) WHERE pos < {M}), i AS (SELECT item, count(*) AS n FROM b GROUP BY item),
        r AS (SELECT 0::BIGINT AS step, []::BIGINT[] AS done, range({M}) AS pass, 0::BIGINT AS at, -1::BIGINT AS pos
            UNION ALL SELECT step + 1, list_append(x.done, x.pos), CASE WHEN (x.at + 1) * {k} >= len(x.pass) THEN {left} ELSE x.pass END,
                CASE WHEN (x.at + 1) * {k} >= len(x.pass) THEN 0 ELSE x.at + 1 END, x.pos
            FROM (SELECT r.step, r.done, r.pass, r.at, {pick} AS pos FROM r WHERE len(r.done) < {N if reducer == "grow" else M - N}) AS x)
        SELECT r.step AS {name}, d.tid FROM r JOIN d USING (pos) WHERE r.step > 0"""


def _mindist() -> str:
    """Grouped trimming to n and then on while a removal does not raise D2, as a recursive query; D2
    is compared as a fraction of whole numbers."""
    gone = lambda done: f"(SELECT count(*) FROM b WHERE b.item = i.item AND NOT list_contains({done}, b.pos))"
    num = lambda done: f"(SELECT sum(({M} * {gone(done)} - ({M} - len({done})) * i.n) ** 2)::HUGEINT FROM i)"
    den = lambda done: f"(({M} - len({done})) * {M})::HUGEINT ** 2"
    score = f"(SELECT coalesce(sum({M} - 2 * ({M} * {gone('r.done')} - ({M} - len(r.done) - 1) * i.n)), 0) FROM b AS t JOIN i ON i.item = t.item WHERE t.pos = g.pos)"
    pick = f"(SELECT g.pos FROM (SELECT unnest(list_slice(r.pass, r.at * {K} + 1, r.at * {K} + {K})) AS pos) AS g ORDER BY {score}, g.pos LIMIT 1)"
    last = f"((y.at + 1) * {K} >= len(y.pass) OR (y.take AND len(y.then) = {M - N}))"
    return f"""WITH RECURSIVE {ranked(W3)}, b AS (SELECT pos, item FROM w JOIN d USING (tid) WHERE pos < {M}), i AS (SELECT item, count(*) AS n FROM b GROUP BY item),
        r AS (SELECT []::BIGINT[] AS done, range({M}) AS pass, 0::BIGINT AS at, -1::BIGINT AS pos, false AS moved, false AS over
            UNION ALL SELECT CASE WHEN y.take THEN y.then ELSE y.done END,
                CASE WHEN {last} THEN list_filter(y.pass, lambda p: NOT list_contains(CASE WHEN y.take THEN y.then ELSE y.done END, p)) ELSE y.pass END,
                CASE WHEN {last} THEN 0 ELSE y.at + 1 END, CASE WHEN y.take THEN y.pos ELSE -1 END, CASE WHEN {last} THEN false ELSE y.moved OR y.take END,
                {last} AND NOT (y.moved OR y.take)
            FROM (SELECT x.*, len(x.done) < {M - N} OR {num('x.then')} * {den('x.done')} <= {num('x.done')} * {den('x.then')} AS take
                FROM (SELECT r.done, r.pass, r.at, r.moved, {pick} AS pos, list_append(r.done, {pick}) AS then FROM r WHERE NOT r.over AND len(r.done) < {M - 1}) AS x) AS y)
        SELECT len(r.done) AS removal_order, d.tid FROM r JOIN d USING (pos) WHERE pos >= 0"""


def _rollback() -> str:
    """The earliest stage of least D2 among the additions of the grow reducer."""
    head, _, _ = _recursive("grow", "d2", K, "step").rpartition("SELECT r.step")
    dist = f"(SELECT sum(({M} * (SELECT count(*) FROM b WHERE b.item = i.item AND list_contains(r.done, b.pos)) - r.step * i.n) ** 2) FROM i) / CAST(r.step * {M} AS DOUBLE) ** 2"
    return f"{head} SELECT CAST(step AS INT) AS best_stage, step AS size FROM r WHERE step > 0 ORDER BY {dist}, step LIMIT 1"


EVALS = f"""SELECT * FROM (VALUES {", ".join(f"('{r}', {k or M}, {measures.evaluations(M, N, k, r)}::BIGINT)" for r in ("trim", "grow") for k in (1, 5, None))}) AS t(reducer, k, dist_evals)"""


@pytest.fixture(scope="module")
def base(spark, tiny):
    return pipelines.base_sample(w3(spark, tiny), M, SEED)[0]


CASES = [(r, dist, K) for r in ("trim", "grow") for dist in ("d1", "d2", "d3", "d4")] + [("trim", "d2", None), ("grow", "d2", None)]


@pytest.mark.parametrize("reducer, dist, k", CASES)
def test_changes_equal_sql(base, duck, reducer, dist, k):
    trace = reduce.reduced_trace(base, N, reducer, dist, k, P1 if dist == "d1" else None)
    assert rows(trace.select(F.col("ord").alias("step"), "tid").toPandas()) == rows(duck.execute(_recursive(reducer, dist, k or M, "step")).df())


def test_least_distance_equals_sql(base, duck):
    trace = reduce.reduced_trace(base, N, "trim", "d2", K, stop="min_distance")
    assert rows(trace.select(F.col("ord").alias("removal_order"), "tid").toPandas()) == rows(duck.execute(_mindist()).df())
    trace = reduce.reduced_trace(base, N, "grow", "d2", K, stop="min_distance", granularity="addition")
    assert rows(trace.agg(F.max("ord").cast("int").alias("best_stage"), F.count(F.lit(1)).alias("size")).toPandas()) == rows(duck.execute(_rollback()).df())


def test_evaluations_equal_sql(base, duck):
    found = [(r, k or M, reduce.reduced_trace(base, N, r, "d2", k).agg(F.max("dist_evals")).first()[0]) for r in ("trim", "grow") for k in (1, 5, None)]
    assert sorted(found) == sorted(duck.execute(EVALS).fetchall())


@pytest.mark.parametrize("name, left", [(f"{r}_{dist}", r == "trim") for r in ("trim", "grow") for dist in ("d1", "d2", "d3", "d4", "greedy_d2")] + [("trim_trace", True), ("grow_trace", False), ("trim_frozen_all", False), ("trim_sharded_d2", False), ("grow_sharded_d2", False)])
def test_queries_reduce_the_whole_workload(spark, tiny, name, left):
    size = size_of(w3(spark, tiny))
    m, n = math.floor(0.3 * size + 1e-9), math.floor(0.05 * size + 1e-9)
    found = catalog.queries()[name](spark, tiny).count()
    assert abs(found - (m - n if left else n)) <= ("sharded" in name)


def test_evaluations_of_the_whole_workload(spark, tiny):
    size = size_of(w3(spark, tiny))
    m, n = math.floor(0.3 * size + 1e-9), math.floor(0.05 * size + 1e-9)
    found = {(r["reducer"], r["k"]): r["dist_evals"] for r in catalog.queries()["eval_counts"](spark, tiny).collect()}
    assert found == {(r, k or m): measures.evaluations(m, n, k, r) for r in ("trim", "grow") for k in (1, 10, None)}
