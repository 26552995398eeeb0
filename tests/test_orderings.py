"""Orderings that the experiments report, on the smallest tables: which ranking is better, and what the novelty filter changes."""

from pyspark.sql import functions as F

from pairsieve import queries_score as Q
from pairsieve.methods import measure as M
from pairsieve.methods import overlap as O
from pairsieve.methods import prefilter as P
from pairsieve.methods import redundancy as N
from pairsieve.methods import select as S
from pairsieve.plans.staging import stage
from pairsieve.sources import corpora as C
from tests.conftest import SF


def test_overlap_ranks_above_random(spark):
    rows = Q.judged(spark, SF)
    ws, wt, u = Q.cross_words(spark, SF)
    scored = S.random_score(O.score(rows, "stok", "ttok", ws, wt, 1, u, u, "oc")).withColumnRenamed("score", "random")
    long = scored.select("pair_id", "is_parallel", "oc_p", "random").unpivot(["pair_id", "is_parallel"], ["oc_p", "random"], "feature", "score")
    got = {r["feature"]: r["precision"] for r in M.precision_at_k(long).collect()}
    assert got["oc_p"] > got["random"]


def test_novelty_covers_more_at_the_same_budget(spark):
    rows = S.random_score(P.initial_filter(C.lag_pairs(spark, SF)))
    words = rows.agg(F.sum(F.size(F.split("tgt", " ")))).first()[0]
    novel = N.novelty_filter(rows).select(*rows.columns)
    plain, new = (M.coverage(S.by_budget(x, budget=words // 10), rows, "src", 2).first()["chosen"] for x in (rows, novel))
    assert new >= plain


def test_language_rule_drops_wrong_languages(spark):
    from pairsieve.queries_language import flagged_crawl

    by = {r["error_type"]: r["dropped"] for r in flagged_crawl(spark, SF).groupBy("error_type").agg(F.avg((~F.col("lang_ok")).cast("double")).alias("dropped")).collect()}
    assert by["copy"] > 0.5 and by["wrong_language"] > by["none"]


def test_no_filter_or_selection_gathers_rows_in_one_task(spark):
    """No window over a single partition of rows, no cross join without a bound."""
    pairs = stage(C.lag_pairs(spark, SF))
    for df in (P.initial_filter(pairs), P.funnel(pairs)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "Window" not in plan and "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
