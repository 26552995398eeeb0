"""Queries: language detection, and the initial filter with all of its rules over the crawl, with their twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from pairsieve.methods import langid as LI
from pairsieve.methods import prefilter as P
from pairsieve.oracles import MASK, NUMS, SHARE, STRIP, TOK, part, twin
from pairsieve.plans.staging import memo, stage
from pairsieve.sources import corpora as C

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(name: str, sql: str | None = None, *needs: str):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = twin(sql, *needs)
        return f

    return put


# language detection
def _grams(c: str, rows: str, keep: str) -> str:
    """``keep`` and every trigram of ``c``; characters are cut once, so that long lines take linear time."""
    cut = f"SELECT {keep}, string_split(' ' || regexp_replace(lower({c}), '[^\\p{{L}}]+', ' ', 'g') || ' ', '') AS z FROM {rows}"
    return f"SELECT {keep}, unnest([z[i] || coalesce(z[i + 1], '') || coalesce(z[i + 2], '') FOR i IN range(1, greatest(len(z) - 2, 1) + 1)]) AS gram FROM ({cut})"


def _detected_sql(grams: str, *ids: str) -> str:
    """The best language of each ``ids`` and its softmax over all languages."""
    key = ", ".join(ids)
    scores = f"SELECT {key}, lang, round(sum(t.n * logp) / sum(t.n) * least(sum(t.n), 20), 9) AS s FROM {grams} t JOIN langid USING (gram) GROUP BY {key}, lang"
    topped = f"SELECT *, max(s) OVER (PARTITION BY {key}) AS top FROM ({scores})"
    return f"SELECT {key}, max_by(lang, (s, lang)) AS det, round(1 / sum(exp(s - top)), 6) AS conf FROM ({topped}) GROUP BY {key}"


part("tri", f"SELECT lang, gram, count(*) AS n FROM ({_grams('line', 'lines', 'lang')}) GROUP BY ALL", "lines")
part("tri_top", "SELECT DISTINCT gram FROM tri", "tri")
part(
    "langid",
    """SELECT gram, lang, ln((coalesce(n, 0) + 1) / (total + (SELECT count(*) FROM tri_top))) AS logp
    FROM tri_top CROSS JOIN (SELECT lang, sum(n) AS total FROM tri GROUP BY lang) LEFT JOIN tri USING (gram, lang)""",
    "tri", "tri_top",
)


def langid_model(s, d):
    return memo(s, ("langid", d), lambda: LI.train(C.lines(s, d)))


add("langid_trigram_table", "SELECT gram, lang, round(logp, 6) AS logp FROM langid", "langid")(lambda s, d: langid_model(s, d).select("gram", "lang", F.round("logp", 6).alias("logp")))
part("tri_line", f"SELECT line_id, gram, count(*) AS n FROM ({_grams('line', 'lines', 'line_id')}) GROUP BY ALL", "lines")
part("detected", _detected_sql("tri_line", "line_id"), "tri_line", "langid")


@add("langid_detect", "SELECT line_id, det, round(conf, 4) AS conf FROM detected", "detected")
def langid_detect(s, d):
    return LI.detect(C.lines(s, d), "line_id", "line", langid_model(s, d)).select("line_id", "det", F.round("conf", 4).alias("conf"))


_SIDES = "(SELECT pair_id, 'src' AS side, src AS x FROM crawl_pairs UNION ALL SELECT pair_id, 'tgt', tgt FROM crawl_pairs)"
part("tri_pair", f"SELECT pair_id, side, gram, count(*) AS n FROM ({_grams('x', _SIDES, 'pair_id, side')}) GROUP BY ALL", "crawl_pairs")
part("det_pair", _detected_sql("tri_pair", "pair_id", "side"), "tri_pair", "langid")
part("wrong_language", "SELECT DISTINCT pair_id FROM det_pair WHERE conf > 0.5 AND det <> CASE side WHEN 'src' THEN 'de' ELSE 'en' END", "det_pair")


@add("filter_language", "SELECT pair_id FROM crawl_pairs ANTI JOIN wrong_language USING (pair_id)", "crawl_pairs", "wrong_language")
def filter_language(s, d):
    return LI.filter_language(C.crawl_pairs(s, d), langid_model(s, d)).select("pair_id")


# the chain with all of its rules, over the crawl
def flagged_crawl(s, d):
    """Crawl pairs with ``lang_ok`` (staged)."""
    return memo(s, ("flagged_crawl", d), lambda: stage(LI.with_language(C.crawl_pairs(s, d), langid_model(s, d)), "flagged"))


part(
    "crawl_flags",
    f"""SELECT *, {STRIP('msrc')} AS ssrc, {STRIP('mtgt')} AS stgt, {SHARE(NUMS('src'), NUMS('tgt'))} > 0.5 AND {SHARE(NUMS('tgt'), NUMS('src'))} > 0.5 AS num_ok,
        len({TOK('src')}) <= 150 AND len({TOK('tgt')}) <= 150 AS len_ok
    FROM (SELECT pair_id, src, tgt, {MASK('src')} AS msrc, {MASK('tgt')} AS mtgt, NOT coalesce(bad, false) AS lang_ok FROM crawl_pairs LEFT JOIN (SELECT pair_id, true AS bad FROM wrong_language) USING (pair_id))""",
    "crawl_pairs", "wrong_language",
)
RULE_SQL = {
    "dedup_masked": "QUALIFY row_number() OVER (PARTITION BY msrc, mtgt ORDER BY pair_id) = 1",
    "identical": "WHERE msrc <> mtgt",
    "numbers": "WHERE num_ok",
    "dedup_stripped": "QUALIFY row_number() OVER (PARTITION BY ssrc, stgt ORDER BY pair_id) = 1",
    "identical_stripped": "WHERE ssrc <> stgt",
    "language": "WHERE lang_ok",
    "length": "WHERE len_ok",
}


def rules_sql(rules) -> str:
    q = "crawl_flags"
    for r in rules:
        q = f"(SELECT * FROM {q} {RULE_SQL[r]})"
    return q


ALL_RULES = list(RULE_SQL)


@add("filter_chain_language", f"SELECT pair_id FROM {rules_sql(ALL_RULES)}", "crawl_flags")
def filter_chain_language(s, d):
    return P.initial_filter(flagged_crawl(s, d), language=F.col("lang_ok"), copies="many").select("pair_id")


def counts_sql(i: int, rule: str) -> str:
    words = lambda c: f"coalesce(sum(len({TOK(c)})), 0)::BIGINT"
    return f"SELECT {i} AS step, '{rule}' AS rule, count(*) AS pairs, {words('src')} AS src_words, {words('tgt')} AS tgt_words FROM {rules_sql(ALL_RULES[:i])}"


@add("filter_funnel_language", " UNION ALL ".join(counts_sql(i, r) for i, r in enumerate(["raw", *ALL_RULES])), "crawl_flags")
def filter_funnel_language(s, d):
    return P.funnel(flagged_crawl(s, d), F.col("lang_ok"))


def _each_rule(s, d, name: str, rules_of):
    """One count per rule of the chain that ``rules_of`` the rule makes."""
    pairs, out = flagged_crawl(s, d), None
    for r in P.RULES:
        one = P.initial_filter(pairs, rules_of(r), F.col("lang_ok"), copies="many").agg(F.lit(r).alias(name), F.count(F.lit(1)).alias("pairs"))
        out = one if out is None else out.unionByName(one)
    return out


@add("filter_leave_one_out_language", " UNION ALL ".join(f"SELECT '{r}' AS left_out, count(*) AS pairs FROM {rules_sql([x for x in ALL_RULES if x != r])}" for r in ALL_RULES), "crawl_flags")
def filter_leave_one_out_language(s, d):
    return _each_rule(s, d, "left_out", lambda r: tuple(x for x in P.RULES if x != r))


@add("filter_each_alone_language", " UNION ALL ".join(f"SELECT '{r}' AS rule, count(*) AS pairs FROM {rules_sql([r])}" for r in ALL_RULES), "crawl_flags")
def filter_each_alone_language(s, d):
    return _each_rule(s, d, "rule", lambda r: (r,))
