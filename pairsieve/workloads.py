"""The experiments: sanity check, translation quality by selection, official-style cube, reduction, ablations."""

from __future__ import annotations

import re
import time

from pyspark.sql import functions as F

from pairsieve import queries_score as Q
from pairsieve.queries_language import ALL_RULES, counts_sql, flagged_crawl
from pairsieve.functions.text import draw, ngrams, tokenize
from pairsieve.methods import align as A
from pairsieve.methods import combine as R
from pairsieve.methods import frames as FR
from pairsieve.methods import lm as L
from pairsieve.methods import measure as M
from pairsieve.methods import overlap as O
from pairsieve.methods import prefilter as P
from pairsieve.methods import redundancy as N
from pairsieve.methods import select as S
from pairsieve.methods import sentvec as SV
from pairsieve.methods import translate as T
from pairsieve.methods import vectors as V
from pairsieve.oracles import TOK, twin
from pairsieve.plans.staging import discard, memo, stage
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


# phrase translation
def phrase_system(s, d, c=None):
    c, links = Q.linked(s, d, "grow") if c is None else (c, A.symmetrize(A.links(c, *Q.hmm(s, d, c=c)), A.links(A.swap(c), *Q.hmm(s, d, True, c), turned=True), "grow"))
    return stage(A.extract_phrases(c, links, 4)), L.fit(c, "ttok", 2).grams[1]


add("translate_phrase")(lambda s, d: T.translate(Q.clean(s, d, "dev"), "pair_id", "stok", *phrase_system(s, d)).select("pair_id", F.array_join("translation", " ").alias("translation")))
add("translate_tune")(lambda s, d: s.createDataFrame(T.tune(Q.clean(s, d, "dev"), "pair_id", "stok", "ttok", *phrase_system(s, d)), "weight string, value double, bleu double"))


# the whole filter over the crawl
def filtered_crawl(s, d):
    """Crawl pairs after all rules of the initial filter, the language rule included."""
    kept = P.initial_filter(flagged_crawl(s, d), language=F.col("lang_ok"), copies="many")
    return stage(Q.toks(kept, "src", "tgt", "is_parallel", "error_type"), "filtered")


#: Words that perplexity rankings look at, tags alike.
ORDER = 6


class Models:
    """Everything that the rankings need from the clean pairs, trained once."""

    def __init__(self, s, d):
        c = self.clean = Q.clean(s, d)
        self.cross, self.mono, self.hmm = Q.cross_words(s, d), Q.mono_words(c), [Q.hmm(s, d), Q.hmm(s, d, True)]
        self.table = stage(Q.t_table(c), "t")
        first = Q.t_table(c, 1).groupBy("s").agg(F.min(F.struct((-F.col("p")).alias("q"), "t")).alias("b"))
        self.partners = stage(first.select(F.col("s").alias("src_tok"), F.col("b.t").alias("tgt_tok")), "partners")
        self.lm = {(mark, x): L.fit(f(c), f"{x}tok", ORDER) for mark, f in (("ppl", lambda v: v), ("tag_ppl", Q.tagged)) for x in "st"}
        units = c.select("pair_id", SV.units("stok", 2).alias("stok"), SV.units("ttok", 2).alias("ttok"))
        self.units = stage(V.random_index_cross(units), "sv")
        self.clean_cov = SV.fit_mahalanobis(stage(self.sentences(c).withColumn("z", SV.difference("s", "t"))), "z")

    def sentences(self, rows):
        a, b = (SV.embed(rows, "pair_id", f"{x}tok", self.units.filter(F.col("lang") == x), V.DIM, x, 2) for x in "st")
        return a.join(b, "pair_id")


def models(s, d):
    return memo(s, ("models", d), lambda: Models(s, d))


def all_scores(rows, m):
    """Every ranking of the sanity check as a column (larger is better) of ``rows``."""
    (ws, wt, u), (wm, um) = m.cross, m.mono
    mt = stage(A.translate_lexical(rows, "pair_id", "stok", m.table, "mt"), "mt")
    sv = stage(m.sentences(rows), "sv")
    parts = [
        O.score(mt, "mt", "ttok", wm, wm, 2, um, um, "overlap_mono").select("pair_id", "overlap_mono_p", "overlap_mono_r"),
        O.score(rows, "stok", "ttok", ws, wt, 1, u, u, "overlap_cross").select("pair_id", "overlap_cross_p", "overlap_cross_r"),
        FR.score_framed(mt, "mt", "ttok", wm, wm, 2, um, um, 1.0, "framed_mono").select("pair_id", "framed_mono_p", "framed_mono_r"),
        FR.score_framed(rows, "stok", "ttok", ws, wt, 1, u, u, 1.0, "framed_cross").select("pair_id", "framed_cross_p", "framed_cross_r"),
        A.score_hmm(rows, *m.hmm[0]).withColumnRenamed("score", "hmm_tgt_given_src"),
        A.score_hmm(A.swap(rows), *m.hmm[1]).withColumnRenamed("score", "hmm_src_given_tgt"),
        S.cipher_aligner(rows.select("pair_id", "src", "tgt"), m.partners).select("pair_id", F.col("score").alias("aligner")),
        S.random_score(rows.select("pair_id")).withColumnRenamed("score", "random"),
        sv.select("pair_id", V.cosine("s", "t").alias("sv_cosine")),
        SV.mahalanobis(sv.select("pair_id", SV.difference("s", "t").alias("z")), "z", m.clean_cov).select("pair_id", (-F.col("distance")).alias("sv_mahalanobis")),
    ]
    for mark, f in (("ppl", lambda v: v), ("tag_ppl", Q.tagged)):
        a, b = (L.perplexity(f(rows), "pair_id", f"{x}tok", m.lm[mark, x], x) for x in "st")
        parts.append(a.join(b, "pair_id").select("pair_id", (-F.log("s")).alias(f"{mark}_src"), (-F.log("t")).alias(f"{mark}_tgt"), L.ratio("s", "t").alias(f"{mark}_ratio")))
    out = rows
    for p in parts:
        out = out.join(stage(p, "score"), "pair_id", "left")
    return stage(out, "scores")


LABELLED = 300
RANKINGS = ["random", "aligner", "overlap_mono_p", "overlap_mono_r", "framed_mono_p", "framed_mono_r", "overlap_cross_p", "overlap_cross_r", "framed_cross_p", "framed_cross_r", "hmm_src_given_tgt", "hmm_tgt_given_src", "sv_cosine", "sv_mahalanobis", "ppl_ratio", "tag_ppl_ratio", "ppl_src", "ppl_tgt", "tag_ppl_src", "tag_ppl_tgt"]
COMBINED = RANKINGS[2:]
"""All rankings but the random one and the aligner's, which are baselines."""
PENALTIES = (0.0, 0.0003, 0.001, 0.003, 0.01, 0.03, 0.1)


def regression(s, d):
    """(penalty and error of ten-fold cross-validation each, the penalty chosen, the relevant features, weights of the refit on them)."""

    def build():
        dev = Q.dev_set(s, d).withColumn("pair_id", F.xxhash64("pair_id", "error_type", "side")).filter("size(stok) > 0 and size(ttok) > 0")
        dev = stage(dev.withColumn("src", F.array_join("stok", " ")).withColumn("tgt", F.array_join("ttok", " ")), "dev")
        scored = all_scores(dev, models(s, d))
        errors = R.cross_validate(scored, COMBINED, PENALTIES)
        penalty = min(errors, key=lambda x: (x[1], -x[0]))[0]
        kept = R.relevant(scored, COMBINED, penalty)
        return errors, penalty, kept, R.fit_l1(scored, kept, penalty)

    return memo(s, ("regression", d), build)


def regression_weights(s, d):
    return regression(s, d)[3]


@add("wl_dev_cv")
def dev_cv(s, d):
    """The regression as published: errors of cross-validation by penalty, the penalty taken, and the weights refitted on relevant features."""
    errors, penalty, _, weights = regression(s, d)
    rows = [("cv error", str(p), float(e)) for p, e in errors] + [("penalty", "chosen", float(penalty))] + [("weight", k or "intercept", float(v)) for k, v in sorted(weights.items())]
    return s.createDataFrame(rows, "step string, name string, value double")


@add("wl_sanity")
def sanity(s, d):
    """Precision at k of all 21 rankings on about 300 filtered pairs in md5 order; k is the number of true pairs among them."""
    few = stage(filtered_crawl(s, d).orderBy(F.md5(F.col("pair_id").cast("string"))).limit(LABELLED), "labelled")
    scores = R.predict(all_scores(few, models(s, d)), regression_weights(s, d), "regression")
    names = [*RANKINGS, "regression"]
    return M.precision_at_k(scores.select("pair_id", "is_parallel", *[F.round(n, 9).alias(n) for n in names]).unpivot(["pair_id", "is_parallel"], names, "feature", "score"))


SYSTEMS = {"Z": ("random", False), "H": ("hmm_tgt_given_src", False), "H+N": ("hmm_tgt_given_src", True), "O": ("overlap_mono_p", False), "O+N": ("overlap_mono_p", True), "R": ("regression", False), "R+N": ("regression", True)}


def system_scores(s, d):
    """The filtered crawl with the score of every system."""
    return memo(s, ("system_scores", d), lambda: stage(R.predict(all_scores(filtered_crawl(s, d), models(s, d)), regression_weights(s, d), "regression"), "systems"))


BUDGETS = {"10M": 0.1, "100M": 0.5}
"""Shares of target words; the small tables need larger shares than 1 and 10 per cent to train anything."""


def selections(s, d, names):
    """(system, budget, pairs chosen) of each system at each budget."""
    scores = system_scores(s, d)
    for name in names:
        score, novel = SYSTEMS[name]
        ranked = N.ranked(scores.select("pair_id", "src", "tgt", "stok", "ttok", F.round(score, 9).alias("score")))
        if novel:
            ranked = N.novelty_filter(ranked)
        ranked = stage(ranked.drop("rank"), "ranking")
        for budget, share in BUDGETS.items():
            chosen = S.by_budget(ranked, share=share).select("pair_id", "src", "stok", "ttok")
            yield name, budget, memo(s, ("selection", d, name, budget), lambda c=chosen: stage(c, "chosen"))


def cube(s, d, tests, names=("Z", "H", "H+N", "O", "O+N", "R+N"), kinds=("lexical", "phrase")):
    """system, mt, budget, test_set, split, bleu of proxies trained on each selection; ``tests``: pair_id, stok, ttok, test_set, split."""
    out = None
    for name, budget, chosen in selections(s, d, names):
        chosen = chosen.filter("size(stok) > 0 and size(ttok) > 0")
        for kind in kinds:
            if kind == "lexical":
                made = A.translate_lexical(tests, "pair_id", "stok", Q.t_table(chosen))
            else:  # the second proxy sees sentences of at most 60 tokens a side
                made = T.translate(tests, "pair_id", "stok", *phrase_system(s, d, stage(chosen.filter("size(stok) <= 60 and size(ttok) <= 60"))))
            one = M.bleu(made, ["test_set", "split"], "translation", "ttok").select(F.lit(name).alias("system"), F.lit(kind).alias("mt"), F.lit(budget).alias("budget"), "test_set", "split", F.round("bleu", 4).alias("bleu"))
            out = one if out is None else out.unionByName(one)
    return stage(out, "cube")


def held_out(s, d):
    """The clean pairs' development and test parts as test sets."""
    t = Q.clean(s, d, "dev").withColumn("split", F.lit("dev")).unionByName(Q.clean(s, d, "test").withColumn("split", F.lit("test")))
    return memo(s, ("held_out", d), lambda: stage(t.withColumn("test_set", F.col("split"))))


@add("wl_mt_quality")
def mt_quality(s, d):
    return cube(s, d, held_out(s, d))


@add("wl_official")
def official(s, d):
    """Seven sources as domains (the first is the development set); all systems, by both proxies, as submissions, with ranks."""
    held = Q.clean(s, d, "dev").unionByName(Q.clean(s, d, "test")).withColumn("doc_id", F.floor(F.col("pair_id") / 1_000_000))
    src = C.read(s, d, "documents").select("doc_id", "source")
    t = held.join(src, "doc_id").withColumn("k", F.pmod(F.regexp_extract("source", "([0-9]+)$", 1).cast("int"), F.lit(7)))
    t = t.select("pair_id", "stok", "ttok", F.concat(F.lit("domain"), "k").alias("test_set"), F.when(F.col("k") == 0, "dev").otherwise("test").alias("split"))
    return M.ranks(cube(s, d, stage(t), tuple(SYSTEMS)), ["mt", "budget", "test_set"])


@add("wl_novelty_ablation")
def novelty_ablation(s, d):
    """What the novelty filter adds to systems H and O at both budgets: mean BLEU difference of the lexical proxy, and the share of the crawl's
    source bigrams that the selections cover without and with it."""
    pairs = (("H", "H+N"), ("O", "O+N"))
    names = [x for p in pairs for x in p]
    every = system_scores(s, d).select("src")
    kinds = lambda df, x: df.select(F.explode(ngrams(tokenize("src"), 2)).alias("g")).agg(F.count_distinct("g").alias(x))
    covered = None
    for name, budget, chosen in selections(s, d, names):
        one = kinds(chosen, "n").select(F.lit(name).alias("system"), F.lit(budget).alias("budget"), "n")
        covered = one if covered is None else covered.unionByName(one)
    covered = stage(covered.crossJoin(kinds(every, "every")).withColumn("share", F.round(F.try_divide("n", "every"), 6)), "covered")  # one row each
    bleu = cube(s, d, held_out(s, d), names, ("lexical",)).groupBy("system", "budget").agg(F.avg("bleu").alias("bleu"))
    both = stage(bleu.join(covered, ["system", "budget"]), "both")
    a, b = (both.select(F.col("system").alias(k), "budget", F.col("bleu").alias(f"bleu_{k}"), F.col("share").alias(f"share_{k}")) for k in ("plain", "novel"))
    known = s.createDataFrame(pairs, "plain string, novel string")
    return a.join(known, "plain").join(b, ["novel", "budget"]).select("plain", "novel", "budget", F.round(F.col("bleu_novel") - F.col("bleu_plain"), 4).alias("bleu_difference"), "share_plain", "share_novel")


_REDUCED = " UNION ALL ".join(counts_sql(i, r) for i, r in enumerate(["raw", *ALL_RULES]))


@add("wl_reduction", f"SELECT *, round(pairs / max(pairs) OVER (), 6) AS pair_share, round(tgt_words / max(tgt_words) OVER (), 6) AS word_share FROM ({_REDUCED})", "crawl_flags")
def reduction(s, d):
    """The funnel over the crawl, all rules, with what is left of the raw pairs and words."""
    steps = P.funnel(flagged_crawl(s, d), F.col("lang_ok"))
    raw = F.broadcast(steps.filter("step = 0").select(F.col("pairs").alias("p0"), F.col("tgt_words").alias("w0")))  # one row
    share = lambda x, y: F.round(F.try_divide(F.col(x), F.col(y)), 6)
    return steps.crossJoin(raw).withColumn("pair_share", share("pairs", "p0")).withColumn("word_share", share("tgt_words", "w0")).drop("p0", "w0")


@add("wl_framed")
def framed(s, d):
    """Precision at k of the cross metric for beta from 0 to 1, and the share of pairs that score 0."""
    ws, wt, u = Q.cross_words(s, d)
    rows, out = Q.judged(s, d), None
    for beta in (0.0, 0.25, 0.5, 1.0):
        scored = stage(FR.score_framed(rows, "stok", "ttok", ws, wt, 1, u, u, beta).withColumn("score", F.round("fr_p", 9)))
        zero = scored.agg(F.round(F.avg((F.col("score") == 0).cast("double")), 6).alias("zero_share"))
        one = M.precision_at_k(scored.select("pair_id", "is_parallel", "score", F.lit(f"beta={beta}").alias("feature"))).crossJoin(zero)  # one row each
        out = one if out is None else out.unionByName(one)
    return out


add("wl_vectors", "SELECT 'cosine' AS feature, any_value(k)::BIGINT AS k, round(sum(CASE WHEN rn <= k AND is_parallel THEN 1 ELSE 0 END) / any_value(k), 6) AS precision FROM (SELECT *, row_number() OVER (ORDER BY round(list_cosine_similarity(u::DOUBLE[], v::DOUBLE[]), 9) DESC, pair_id) AS rn, sum(is_parallel::INT) OVER () AS k FROM vector_pairs)", "vector_pairs")(
    lambda s, d: M.precision_at_k(C.vector_pairs(s, d).select("pair_id", "is_parallel", F.lit("cosine").alias("feature"), F.round(V.cosine("u", "v"), 9).alias("score")))
)
add("wl_vectors_mahalanobis")(lambda s, d: M.precision_at_k(Q.QUERIES["sv_mahalanobis"](s, d).select("pair_id", "is_parallel", F.lit("mahalanobis").alias("feature"), (-F.col("distance")).alias("score"))))


@add("wl_label_perplexity")
def label_perplexity(s, d):
    """Labelled documents ranked by perplexity under a model of the unlabelled ones; k is the number of good ones."""
    docs = C.read(s, d, "documents").join(C.read(s, d, "labels"), "doc_id", "left").select("doc_id", tokenize("text").alias("tok"), "quality")
    docs = stage(docs.filter("size(tok) > 0"))
    model = L.fit(docs.filter("quality is null"), "tok", 2)
    judged = docs.filter("quality is not null")
    scored = L.perplexity(judged, "doc_id", "tok", model).join(judged.select("doc_id", "quality"), "doc_id")
    return M.precision_at_k(scored.select(F.col("doc_id").alias("pair_id"), (F.col("quality") == 1).alias("is_parallel"), F.lit("perplexity").alias("feature"), (-F.col("ppl")).alias("score")))


add("measure_coverage", "SELECT *, round(chosen / every, 6) AS share FROM (" + f"SELECT 2 AS n, (SELECT count(DISTINCT g) FROM (SELECT unnest(GRAMS) AS g FROM ranked WHERE rank <= 500)) AS chosen, (SELECT count(DISTINCT g) FROM (SELECT unnest(GRAMS) AS g FROM ranked)) AS every".replace("GRAMS", f"[array_to_string({TOK('src')}[i : i + 1], ' ') FOR i IN range(1, len({TOK('src')}))]") + ")", "ranked")(
    lambda s, d: (lambda r: M.coverage(r.filter("rank <= 500"), r, "src", 2))(stage(N.ranked(S.random_score(P.initial_filter(C.lag_pairs(s, d))))))
)
add("measure_lengths", f"SELECT bin, pairs, round(p, 6) AS share, round(-sum(p * log2(p)) OVER (), 6) AS entropy FROM (SELECT bin, count(*) AS pairs, count(*) / sum(count(*)) OVER () AS p FROM (SELECT floor(len({TOK('src')}) / 10)::BIGINT AS bin FROM lag_pairs) GROUP BY bin)", "lag_pairs")(lambda s, d: M.lengths(C.lag_pairs(s, d)))


# engine measures
def _headline(pairs):
    """The methods that scale is judged by, over ``pairs``: name and result."""
    kept = P.initial_filter(pairs, copies="many")
    scored = stage(S.random_score(kept), "scored")
    return (("initial filter", kept), ("novelty filter", N.novelty_filter(scored)), ("budget", S.by_budget(scored, share=0.1)))


@add("wl_engine_measures")
def engine_measures(s, d):
    """What the plans of the headline methods are made of: exchanges, sorts, joins, windows, nodes that leave the JVM."""
    kinds = {"exchanges": r"\bExchange ", "broadcasts": "BroadcastExchange", "sorts": r"\bSort ", "merge_joins": "SortMergeJoin", "windows": r"\bWindow ", "python_nodes": "InArrow|InPandas|EvalPython"}
    rows = []
    for name, df in _headline(stage(C.lag_pairs(s, d), "pairs")):
        plan = df._jdf.queryExecution().executedPlan().toString()
        rows.append((name, *[len(re.findall(k, plan)) for k in kinds.values()]))
    return s.createDataFrame(rows, "method string, " + ", ".join(f"{k} int" for k in kinds))


@add("wl_scale_sweep")
def scale_sweep(s, d):
    """Seconds and rows a second of the headline methods on a quarter, a half and all of the line pairs (by md5 of their id).

    What the initial filter leaves is written with its scores, which counts as its time; the others read that.
    """
    every, rows = stage(C.lag_pairs(s, d), "pairs"), []
    for share in (25, 50, 100):
        pairs = every if share == 100 else stage(every.filter(draw(F.col("pair_id"), 100) < share), "part")
        n = pairs.count()

        def timed(name, make):
            began = time.time()
            made = make()
            kept = made.count()
            took = time.time() - began
            rows.append((share, name, n, kept, round(took, 3), round(n / max(took, 1e-3), 1)))
            return made

        scored = timed("initial filter", lambda: stage(S.random_score(P.initial_filter(pairs, copies="many")), "scored"))  # written once, for what follows
        timed("novelty filter", lambda: N.novelty_filter(scored))
        timed("budget", lambda: S.by_budget(scored, share=0.1))
        discard(scored, *([] if share == 100 else [pairs]))
    return s.createDataFrame(rows, "share int, method string, pairs long, kept long, seconds double, pairs_a_second double")
