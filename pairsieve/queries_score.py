"""Queries: features, combination, measures, with their twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from pairsieve.functions.text import draw, ngrams
from pairsieve.methods import align as A
from pairsieve.methods import combine as R
from pairsieve.methods import frames as FR
from pairsieve.methods import lm as L
from pairsieve.methods import measure as M
from pairsieve.methods import overlap as O
from pairsieve.methods import prefilter as P
from pairsieve.methods import select as S
from pairsieve.methods import sentvec as SV
from pairsieve.methods import synth as Y
from pairsieve.methods import vectors as V
from pairsieve.oracles import DRAW, GRAMS, TOK, part, twin
from pairsieve.plans.staging import memo, stage
from pairsieve.queries_language import ALL_RULES, flagged_crawl, rules_sql
from pairsieve.sources import corpora as C

QUERIES: dict = {}
SQL: dict[str, str] = {}
DIM = V.DIM


def add(name: str, sql: str | None, *needs: str):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = twin(sql, *needs)
        return f

    return put


def toks(df, *keep):
    words = lambda c: F.filter(F.split(c, " "), lambda x: x != "")
    return df.select("pair_id", words("src").alias("stok"), words("tgt").alias("ttok"), *keep)


def clean(s, d, split="train"):
    """Trusted pairs: the training part of the cipher pairs."""
    return memo(s, ("clean", d, split), lambda: stage(toks(C.cipher_pairs(s, d).filter(F.col("split") == split)), "clean"))


def judged(s, d):
    """Crawl pairs that the initial filter leaves, all of its rules included, with their truth."""
    kept = lambda: P.initial_filter(flagged_crawl(s, d), language=F.col("lang_ok"), copies="many")
    return memo(s, ("judged", d), lambda: stage(toks(kept(), "is_parallel", "error_type"), "judged"))


def r6(c, name=None):
    return F.round(c, 6).alias(name or c)


part("clean", "SELECT pair_id, string_split(src, ' ') AS stok, string_split(tgt, ' ') AS ttok FROM cipher_pairs WHERE split = 'train'", "cipher_pairs")
part("dev_clean", "SELECT pair_id, string_split(src, ' ') AS stok, string_split(tgt, ' ') AS ttok FROM cipher_pairs WHERE split = 'dev'", "cipher_pairs")
_WORDS = lambda c: f"list_filter(string_split({c}, ' '), lambda x: x <> '')"
part(
    "judged",
    f"""SELECT pair_id, {_WORDS('src')} AS stok, {_WORDS('tgt')} AS ttok, is_parallel, error_type
    FROM {rules_sql(ALL_RULES)} JOIN (SELECT pair_id, is_parallel, error_type FROM crawl_pairs) USING (pair_id)""",
    "crawl_flags", "crawl_pairs",
)
for _x in "st":
    part(f"idf_{_x}", f"SELECT token, count(*) AS df, ln(((SELECT count(*) FROM clean) + 1) / (count(*) + 1)) + 1 AS idf FROM (SELECT unnest(list_distinct({_x}tok)) AS token FROM clean) GROUP BY token", "clean")
_VEC = "[" + ", ".join(f"sum(n * (2 * ((h >> {k}) & 1) - 1))::DOUBLE" for k in range(DIM)) + "] AS vec"
_H = "('0x' || substr(md5(context::VARCHAR), 1, 8))::BIGINT AS h"
part("cross_context", f"SELECT *, 1 AS n, {_H} FROM (SELECT pair_id AS context, 's' AS lang, unnest(list_distinct(stok)) AS token FROM clean UNION ALL SELECT pair_id, 't', unnest(list_distinct(ttok)) FROM clean)", "clean")
part("vec_cross", f"SELECT token, lang, {_VEC} FROM cross_context GROUP BY token, lang", "cross_context")
part("mono_context", f"SELECT *, {_H} FROM (SELECT token, context, count(*) AS n FROM (SELECT token, unnest(list_filter([CASE WHEN i + k BETWEEN 1 AND len(t) AND k <> 0 THEN t[i + k] END FOR k IN [-2, -1, 0, 1, 2]], lambda x: x IS NOT NULL)) AS context FROM (SELECT ttok AS t, unnest(ttok) AS token, generate_subscripts(ttok, 1) AS i FROM clean)) GROUP BY ALL)", "clean")
part("vec_mono", f"SELECT token, {_VEC} FROM mono_context GROUP BY token", "mono_context")
_SHOW = "array_to_string([x::BIGINT FOR x IN vec], ',') AS vec"


def shown(df):
    return df.withColumn("vec", F.array_join(F.transform("vec", lambda x: x.cast("long").cast("string")), ","))


add("idf_table", "SELECT token, df, round(idf, 6) AS idf FROM idf_t", "idf_t")(lambda s, d: V.idf(clean(s, d), "ttok").select("token", "df", r6("idf")))
add("vec_mono", f"SELECT token, {_SHOW} FROM vec_mono", "vec_mono")(lambda s, d: shown(V.random_index_mono(clean(s, d), "ttok")))
add("vec_cross", f"SELECT token, lang, {_SHOW} FROM vec_cross", "vec_cross")(lambda s, d: shown(V.random_index_cross(clean(s, d))))


@add("vec_cosine", "SELECT src_tok, tgt_tok, round(list_inner_product(a.vec, b.vec) / sqrt(list_inner_product(a.vec, a.vec) * list_inner_product(b.vec, b.vec)), 6) AS cosine FROM lexicon JOIN vec_cross a ON a.token = src_tok AND a.lang = 's' JOIN vec_cross b ON b.token = tgt_tok AND b.lang = 't'", "lexicon", "vec_cross")
def vec_cosine(s, d):
    v = stage(V.random_index_cross(clean(s, d)), "vec")
    a, b = v.filter("lang = 's'").select(F.col("token").alias("src_tok"), F.col("vec").alias("a")), v.filter("lang = 't'").select(F.col("token").alias("tgt_tok"), F.col("vec").alias("b"))
    return C.lexicon(s, d).join(a, "src_tok").join(b, "tgt_tok").select("src_tok", "tgt_tok", r6(V.cosine("a", "b"), "cosine"))


add("vec_skipgram", None)(lambda s, d: V.skipgram(clean(s, d), "ttok"))
add("vec_mixed_skipgram", None)(lambda s, d: V.mixed_skipgram(clean(s, d)))


@add("vec_procrustes", None)
def vec_procrustes(s, d):
    c = clean(s, d)
    return V.procrustes(stage(V.random_index_mono(c, "stok")), stage(V.random_index_mono(c, "ttok")), C.lexicon(s, d))


def _overlap_sql(pairs: str, e: str, f: str, idf_e: str, idf_f: str, vec_e: str, vec_f: str, n: int) -> str:
    side = lambda c, i, idf, vec: f"SELECT p.pair_id, p.tok, p.{i}, coalesce(w.idf, ln((SELECT count(*) FROM clean) + 1) + 1) AS w, v.vec, coalesce(sqrt(list_inner_product(v.vec, v.vec)), 0) AS nv, m FROM (SELECT pair_id, unnest({c}) AS tok, generate_subscripts({c}, 1) AS {i}, least({n}, len({e}), len({f})) AS m FROM {pairs}) p LEFT JOIN {idf} w ON w.token = p.tok LEFT JOIN {vec} v ON v.token = p.tok"
    return f"""SELECT q.pair_id, coalesce(p, 0) AS p, coalesce(r, 0) AS r FROM {pairs} q LEFT JOIN (
        WITH e AS ({side(e, 'a', idf_e, vec_e)}), f AS ({side(f, 'b', idf_f, vec_f)}),
        cell AS (SELECT e.pair_id, a, b, e.w AS we, f.w AS wf, e.m, CASE WHEN e.nv > 0 AND f.nv > 0 THEN list_inner_product(e.vec, f.vec) / (e.nv * f.nv) WHEN e.tok = f.tok THEN 1.0 ELSE 0.0 END AS s FROM e JOIN f USING (pair_id)),
        gram AS (SELECT pair_id, a - k AS a, b - k AS b, sum(we * s) AS te, sum(wf * s) AS tf, sum(we) AS we, sum(wf) AS wf FROM (SELECT *, unnest(range(m)) AS k FROM cell) GROUP BY pair_id, a - k, b - k HAVING count(*) = any_value(m)),
        pp AS (SELECT pair_id, sum(we * best) / sum(we) AS p FROM (SELECT pair_id, a, any_value(we) AS we, max(te / we) AS best FROM gram GROUP BY pair_id, a) GROUP BY pair_id),
        rr AS (SELECT pair_id, sum(wf * best) / sum(wf) AS r FROM (SELECT pair_id, b, any_value(wf) AS wf, max(tf / wf) AS best FROM gram GROUP BY pair_id, b) GROUP BY pair_id)
        SELECT pair_id, p, r FROM pp JOIN rr USING (pair_id)) USING (pair_id)"""


part("vec_cross_s", "SELECT token, vec FROM vec_cross WHERE lang = 's'", "vec_cross")
part("vec_cross_t", "SELECT token, vec FROM vec_cross WHERE lang = 't'", "vec_cross")
part("score_cross", _overlap_sql("judged", "stok", "ttok", "idf_s", "idf_t", "vec_cross_s", "vec_cross_t", 1), "judged", "idf_s", "idf_t", "vec_cross_s", "vec_cross_t")


def cross_words(s, d, c=None):
    if c is None:
        return memo(s, ("cross_words", d), lambda: cross_words(s, d, clean(s, d)))
    v = stage(V.random_index_cross(c), "vec")
    return [stage(O.words(V.idf(c, f"{x}tok"), v.filter(F.col("lang") == x)), "words") for x in "st"] + [V.unseen_idf(c)]


def mono_words(c):
    return stage(O.words(V.idf(c, "ttok"), V.random_index_mono(c, "ttok")), "words"), V.unseen_idf(c)


@add("overlap_cross", "SELECT pair_id, round(p, 6) AS oc_p, round(r, 6) AS oc_r FROM score_cross", "score_cross")
def overlap_cross(s, d):
    ws, wt, u = cross_words(s, d)
    return O.score(judged(s, d), "stok", "ttok", ws, wt, 1, u, u, "oc").select("pair_id", r6("oc_p"), r6("oc_r"))


@add("overlap_kernel", "SELECT pair_id, round(p, 6) AS oc_p, round(r, 6) AS oc_r FROM score_cross", "score_cross")
def overlap_kernel(s, d):
    """As overlap_cross, with word data joined to the tokens: the way of large vocabularies."""
    ws, wt, u = cross_words(s, d)
    return O.score(judged(s, d), "stok", "ttok", ws, wt, 1, u, u, "oc", most_sent=0).select("pair_id", r6("oc_p"), r6("oc_r"))


_LONG = lambda c: f"list_distinct(list_filter({TOK(c)}, lambda x: length(x) >= 5))"
part(
    "psg_items",
    f"""SELECT *, greatest(least(3, len(ws) - 2), 1) AS need
    FROM (SELECT item_id, text, {_LONG('text')} AS ws, len(string_split(text, chr(10))) AS width FROM benchmark)""",
)
part("psg_docs", "SELECT doc_id, string_split(text, chr(10)) AS every FROM documents WHERE text IS NOT NULL")
part("psg_lines", "SELECT doc_id, len(every) AS height, unnest(every) AS line, generate_subscripts(every, 1) - 1 AS pos FROM psg_docs", "psg_docs")
part(
    "psg_hits",
    f"""SELECT DISTINCT item_id, doc_id, w, need, unnest(range(greatest(pos - width + 1, 0), least(pos, greatest(height - width, 0)) + 1)) AS first
    FROM (SELECT doc_id, height, pos, unnest({_LONG('line')}) AS w FROM psg_lines) JOIN (SELECT item_id, width, need, unnest(ws) AS w FROM psg_items) USING (w)""",
    "psg_lines", "psg_items",
)
part(
    "psg",
    f"""SELECT item_id * 1000000000000 + doc_id * 1000000 + first AS pair_id, {TOK('src')} AS stok, {TOK('tgt')} AS ttok, instr(tgt, src) > 0 AS is_parallel
    FROM (SELECT item_id, doc_id, first, text AS src, array_to_string(every[first + 1 : first + width], chr(10)) AS tgt
        FROM (SELECT item_id, doc_id, first FROM psg_hits GROUP BY item_id, doc_id, first, need HAVING count(*) >= need)
        JOIN psg_docs USING (doc_id) JOIN psg_items USING (item_id))""",
    "psg_hits", "psg_docs", "psg_items",
)


def _passage_sql(n: int) -> str:
    return part(f"psg_{n}", _overlap_sql("psg", "stok", "ttok", "idf_t", "idf_t", "vec_mono", "vec_mono", n), "psg", "idf_t", "vec_mono")


def _passages(s, d, n):
    """The same-language metric on benchmark passages and as many document lines (W8), whatever their length."""
    from pairsieve.functions.text import tokenize

    s.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "500")  # long texts carry a vector a token
    p = C.passage_windows(s, d).select((F.col("item_id") * 1_000_000_000_000 + F.col("line_id")).alias("pair_id"), tokenize("src").alias("stok"), tokenize("tgt").alias("ttok"), "is_parallel")
    w, u = mono_words(clean(s, d))
    return O.score(stage(p), "stok", "ttok", w, w, n, u, u, "o")


for _n, _cols, _names in ((1, "round(p, 6) AS o_p", ("overlap_p_n1",)), (2, "round(p, 6) AS o_p", ("overlap_p_n2",)), (2, "round(r, 6) AS o_r", ("overlap_r_n2",))):
    for _name in _names:
        add(_name, f"SELECT pair_id, {_cols} FROM psg_{_n}", _passage_sql(_n))(lambda s, d, n=_n, c=_cols[-3:]: _passages(s, d, n).select("pair_id", r6(c)))
for _alpha in (0.2, 0.5, 0.8):
    add(f"overlap_f_alpha_{int(_alpha * 100)}", f"SELECT pair_id, round(CASE WHEN {_alpha} * p + {1 - _alpha} * r = 0 THEN 0 ELSE p * r / ({_alpha} * p + {1 - _alpha} * r) END, 6) AS f FROM psg_2", _passage_sql(2))(lambda s, d, a=_alpha: _passages(s, d, 2).select("pair_id", r6(O.fscore("o_p", "o_r", a), "f")))
add("overlap_passages", "SELECT 'overlap' AS feature, sum(is_parallel::INT)::BIGINT AS k, round(sum(CASE WHEN rn <= k AND is_parallel THEN 1 ELSE 0 END) / any_value(k), 6) AS precision FROM (SELECT *, row_number() OVER (ORDER BY round(p, 6) DESC, pair_id) AS rn, sum(is_parallel::INT) OVER () AS k FROM psg_2 JOIN psg USING (pair_id))", _passage_sql(2))(
    lambda s, d: M.precision_at_k(_passages(s, d, 2).select("pair_id", F.lit("overlap").alias("feature"), r6("o_p", "score"), "is_parallel"))
)

# alignment and translation
for _x, (_a, _b) in {"ts": ("stok", "ttok")}.items():
    part("met", f"SELECT pair_id, s, cs, t, ct FROM (SELECT pair_id, s, count(*) AS cs FROM (SELECT pair_id, unnest({_a} || ['<null>']) AS s FROM clean) GROUP BY ALL) JOIN (SELECT pair_id, t, count(*) AS ct FROM (SELECT pair_id, unnest({_b}) AS t FROM clean) GROUP BY ALL) USING (pair_id)", "clean")
    for _k in (1, 2, 3, 4):
        _w = "SELECT *, 1.0::DOUBLE AS p FROM met" if _k == 1 else f"SELECT met.*, p FROM met JOIN t{_k - 1} USING (s, t)"
        _c = f"SELECT s, t, sum(ct * cs * p / z) AS c FROM (SELECT *, sum(cs * p) OVER (PARTITION BY pair_id, t) AS z FROM ({_w})) GROUP BY s, t"
        part(f"t{_k}", f"SELECT s, t, c / sum(c) OVER (PARTITION BY s) AS p FROM ({_c})", *(("met",) if _k == 1 else ("met", f"t{_k - 1}")))
for _k in (1, 2):
    add(f"align_lexical_{_k}", f"SELECT s, t, round(p, 6) AS p FROM t{_k}", f"t{_k}")(lambda s, d, k=_k: A.fit_lexical(clean(s, d), k).select("s", "t", r6("p")))
add("align_lexical_score", "SELECT pair_id, round(sum(ct * ln(greatest(q / le, 1e-9))) / sum(ct), 5) AS score FROM (SELECT pair_id, t, any_value(ct) AS ct, any_value(le) AS le, sum(cs * coalesce(p, 0)) AS q FROM (SELECT pair_id, s, count(*) AS cs, any_value(le) AS le FROM (SELECT pair_id, unnest(stok || ['<null>']) AS s, len(stok) + 1 AS le FROM judged) GROUP BY pair_id, s) JOIN (SELECT pair_id, t, count(*) AS ct FROM (SELECT pair_id, unnest(ttok) AS t FROM judged) GROUP BY ALL) USING (pair_id) LEFT JOIN t2 USING (s, t) GROUP BY pair_id, t) GROUP BY pair_id", "judged", "t2")(
    lambda s, d: A.Lexical(clean(s, d), 2).score(judged(s, d)).select("pair_id", F.round("score", 5).alias("score"))
)
part("best", "SELECT s, min_by(t, (-round(p, 12), t)) AS best FROM t2 WHERE s <> '<null>' GROUP BY s", "t2")
part("translated", "SELECT j.pair_id, any_value(j.stok) AS stok, any_value(j.ttok) AS ttok, list(coalesce(best, s) ORDER BY i) AS mt FROM (SELECT pair_id, stok, ttok, unnest(stok) AS s, generate_subscripts(stok, 1) AS i FROM judged) j LEFT JOIN best USING (s) GROUP BY j.pair_id", "judged", "best")


def t_table(c, k=2):
    """What translations need of a lexical table: the likeliest partners (p to 12 digits); ``c``: pairs, or a table with at least ``k`` rounds."""
    return (c if isinstance(c, A.Lexical) else A.Lexical(c, k)).likeliest(k)


def lexical(s, d):
    """Four rounds over the trusted pairs, for all that looks at the same pairs after one to four of them."""
    return memo(s, ("lexical", d), lambda: A.Lexical(clean(s, d), 4))


add("translate_lexical", "SELECT pair_id, array_to_string(mt, ' ') AS mt FROM translated", "translated")(lambda s, d: A.translate_lexical(judged(s, d), "pair_id", "stok", t_table(clean(s, d)), "mt").select("pair_id", F.array_join("mt", " ").alias("mt")))
part("score_mono", _overlap_sql("translated", "mt", "ttok", "idf_t", "idf_t", "vec_mono", "vec_mono", 2), "translated", "idf_t", "vec_mono")


def mono_scored(s, d, c=None, pairs=None):
    c = clean(s, d) if c is None else c
    pairs = judged(s, d) if pairs is None else pairs
    w, u = mono_words(c)
    return O.score(stage(A.translate_lexical(pairs, "pair_id", "stok", t_table(c), "mt")), "mt", "ttok", w, w, 2, u, u, "om")


add("overlap_mono", "SELECT pair_id, round(p, 6) AS om_p, round(r, 6) AS om_r FROM score_mono", "score_mono")(lambda s, d: mono_scored(s, d).select("pair_id", r6("om_p"), r6("om_r")))


def hmm(s, d, back=False, c=None):
    if c is None:
        return memo(s, ("hmm", d, back), lambda: hmm(s, d, back, clean(s, d)))
    c = A.swap(c) if back else c
    return A.train_hmm(c, A.Lexical(c, 3, prune=1e-4, ids=True), 2)


add("align_hmm_score_ts", None)(lambda s, d: A.score_hmm(judged(s, d), *hmm(s, d)))
add("align_hmm_score_st", None)(lambda s, d: A.score_hmm(A.swap(judged(s, d)), *hmm(s, d, True)))


def linked(s, d, method):
    c = clean(s, d)
    return c, A.symmetrize(*(stage(A.links(None, *hmm(s, d, back), turned=back), "links") for back in (False, True)), method)


for _m in ("union", "intersection", "grow"):
    add(f"align_links_{_m}", None)(lambda s, d, m=_m: linked(s, d, m)[1])
add("align_phrases", None)(lambda s, d: A.extract_phrases(*linked(s, d, "grow")))

# language models
FIXED = L.FIXED


def lm_parts(key: str, tok: str, source: str, order: int, tags: bool = False) -> str:
    """Twin of a fixed-discount model over ``source``'s ``tok``; returns the name of the unigram part."""
    part(f"{key}_sents", f"SELECT ['<s>'] || {tok} || ['</s>'] AS t FROM {source}", source)
    part(f"{key}_c{order}", f"SELECT ctx, w, count(*) AS c FROM (SELECT array_to_string(t[i - {order - 1} : i - 1], ' ') AS ctx, t[i] AS w FROM (SELECT t, unnest(range({order}, len(t) + 1)) AS i FROM {key}_sents)) GROUP BY ALL", f"{key}_sents")
    for k in range(order, 1, -1):
        part(f"{key}_d{k}", f"SELECT ctx, w, greatest(c - {FIXED}, 0) / sum(c) OVER (PARTITION BY ctx) AS d, sum(least({FIXED}, c)) OVER (PARTITION BY ctx) / sum(c) OVER (PARTITION BY ctx) AS g FROM {key}_c{k}", f"{key}_c{k}")
        part(f"{key}_c{k - 1}", f"SELECT CASE WHEN instr(ctx, ' ') > 0 THEN substr(ctx, instr(ctx, ' ') + 1) ELSE '' END AS ctx, w, count(*) AS c FROM {key}_c{k} GROUP BY 1, 2", f"{key}_c{k}")
    part(f"{key}_u", f"SELECT sum(c) AS total, count(*) AS v, {FIXED} * count(*) / (count(*) + 1) / sum(c) AS spare FROM {key}_c1", f"{key}_c1")
    return part(f"{key}_d1", f"SELECT w, (c - {FIXED}) / total + spare AS d FROM {key}_c1, {key}_u", f"{key}_c1", f"{key}_u")


def ppl_part(key: str, tok: str, source: str, order: int, name: str) -> str:
    """Perplexity of ``source``'s ``tok`` under the model ``key``."""
    q = f"SELECT pair_id, t, unnest(range(2, len(t) + 1)) AS i FROM (SELECT pair_id, ['<s>'] || {tok} || ['</s>'] AS t FROM {source})"
    cols = ", ".join(f"CASE WHEN i > {k} THEN array_to_string(t[i - {k} : i - 1], ' ') END AS c{k}" for k in range(1, order))
    p = f"coalesce(d1.d, (SELECT spare FROM {key}_u))"
    joins = f"LEFT JOIN {key}_d1 d1 ON d1.w = r.w"
    for k in range(1, order):
        joins += f" LEFT JOIN {key}_d{k + 1} g{k} ON g{k}.ctx = c{k} AND g{k}.w = r.w LEFT JOIN (SELECT DISTINCT ctx, g FROM {key}_d{k + 1}) x{k} ON x{k}.ctx = c{k}"
        p = f"(coalesce(g{k}.d, 0) + coalesce(x{k}.g, 1) * {p})"
    return part(name, f"SELECT pair_id, exp(-avg(ln({p}))) AS ppl FROM (SELECT pair_id, t[i] AS w, {cols} FROM ({q})) r {joins} GROUP BY pair_id", source, f"{key}_d1", *(f"{key}_d{k}" for k in range(2, order + 1)))


lm_parts("lt2", "ttok", "clean", 2)
lm_parts("lt3", "ttok", "clean", 3)
lm_parts("ls3", "stok", "clean", 3)
ppl_part("lt3", "ttok", "judged", 3, "ppl_t")
ppl_part("ls3", "stok", "judged", 3, "ppl_s")
add("lm_counts", " UNION ALL ".join(f"SELECT {n} AS \"order\", gram, count(*) AS n FROM (SELECT unnest({GRAMS('t', n)}) AS gram FROM lt3_sents) GROUP BY gram" for n in (1, 2, 3)), "lt3_sents")(lambda s, d: L.counts(clean(s, d), "ttok", 3))
add("lm_counts_pruned", " UNION ALL ".join(f"SELECT {n} AS \"order\", gram, count(*) AS n FROM (SELECT unnest({GRAMS('t', n)}) AS gram FROM lt3_sents) GROUP BY gram HAVING count(*) >= {2 if n > 1 else 1}" for n in (1, 2, 3)), "lt3_sents")(lambda s, d: L.counts(clean(s, d), "ttok", 3, 2))
add("lm_continuations", "SELECT w, c FROM lt2_c1", "lt2_c1")(lambda s, d: L.spans(clean(s, d), "ttok", 2).distinct().groupBy("w").agg(F.count(F.lit(1)).alias("c")))
for _o, _n in ((2, "lm_kn_bigram"), (3, "lm_kn_trigram")):
    add(_n, f"SELECT ctx, w, round(d, 6) AS d FROM lt{_o}_d{_o}", f"lt{_o}_d{_o}")(lambda s, d, o=_o: L.fit(clean(s, d), "ttok", o).grams[-1].select("ctx", "w", r6("d")))
add("lm_perplexity", "SELECT pair_id, round(ppl, 4) AS ppl FROM ppl_t", "ppl_t")(lambda s, d: L.perplexity(judged(s, d), "pair_id", "ttok", L.fit(clean(s, d), "ttok", 3)).select("pair_id", F.round("ppl", 4).alias("ppl")))


@add("lm_ppl_ratio", "SELECT pair_id, round(least(a.ppl, b.ppl) / greatest(a.ppl, b.ppl), 6) AS ratio FROM ppl_s a JOIN ppl_t b USING (pair_id)", "ppl_s", "ppl_t")
def lm_ppl_ratio(s, d):
    c, j = clean(s, d), judged(s, d)
    a, b = (L.perplexity(j, "pair_id", f"{x}tok", L.fit(c, f"{x}tok", 3), x) for x in "st")
    return a.join(b, "pair_id").select("pair_id", r6(L.ratio("s", "t"), "ratio"))


_PRUNED = f"SELECT ctx, w, round((c - {FIXED}) / total, 6) AS d FROM (SELECT *, sum(c) OVER (PARTITION BY ctx) AS total FROM lt3_c3) WHERE c >= 2"
add("lm_pruned", _PRUNED, "lt3_c3")(lambda s, d: L.fit(clean(s, d), "ttok", 3, min_count={2: 2, 3: 2}).grams[-1].select("ctx", "w", r6("d")))
add("lm_modified", None)(lambda s, d: L.fit(clean(s, d), "ttok", 3, "modified").grams[-1])
lm_parts("lt6", "ttok", "clean", 6)
ppl_part("lt6", "ttok", "judged", 6, "ppl6_t")


@add("lm_order6", "SELECT pair_id, round(ppl, 4) AS ppl FROM ppl6_t", "ppl6_t")
def lm_order6(s, d):
    return L.perplexity(judged(s, d), "pair_id", "ttok", L.fit(clean(s, d), "ttok", 6)).select("pair_id", F.round("ppl", 4).alias("ppl"))


@add("lm_mixture", None)
def lm_mixture(s, d):
    """Weights of four components (sources by their number, others by a hash), trained on eight tenths of the texts and fitted on all of the rest."""
    number = F.regexp_extract(F.coalesce("source", F.lit("")), "([0-9]{1,18})$", 1).try_cast("long")
    c = C.cut_once(C.lines(s, d).filter("lang = 'en'")).filter("size(tok) > 0").withColumn("part", F.coalesce(number % 4, draw(F.coalesce("source", F.lit("")), 4)))
    c = stage(c.select("line_id", "tok", "part", (draw(F.array_join("tok", " "), 10) < 8).alias("train")))
    w = L.mixture([L.fit(c.filter(F.col("train") & (F.col("part") == k)), "tok", 5) for k in range(4)], c.filter("not train"), "line_id", "tok", 5)
    return s.createDataFrame([(k, float(x)) for k, x in enumerate(w)], "part int, weight double")


_TAG = lambda x: f"CASE WHEN regexp_matches({x}, '^[0-9]+$') THEN 'NUM' WHEN length({x}) <= 1 THEN CASE WHEN regexp_matches({x}, '\\p{{L}}') THEN 'S1' ELSE 'PUN' END WHEN length({x}) <= 3 THEN 'F_' || {x} ELSE 'X_' || right({x}, 2) END"
part("clean_tags", f"SELECT pair_id, [{_TAG('x')} FOR x IN stok] AS stok, [{_TAG('x')} FOR x IN ttok] AS ttok FROM clean", "clean")
part("judged_tags", f"SELECT pair_id, [{_TAG('x')} FOR x IN stok] AS stok, [{_TAG('x')} FOR x IN ttok] AS ttok FROM judged", "judged")
lm_parts("gt3", "ttok", "clean_tags", 3)
lm_parts("gs3", "stok", "clean_tags", 3)
ppl_part("gt3", "ttok", "judged_tags", 3, "tag_ppl_t")
ppl_part("gs3", "stok", "judged_tags", 3, "tag_ppl_s")
lm_parts("gt6", "ttok", "clean_tags", 6)
ppl_part("gt6", "ttok", "judged_tags", 6, "tag_ppl6_t")


def tagged(df):
    return df.withColumn("stok", L.tags("stok")).withColumn("ttok", L.tags("ttok"))


add("tag_shape", "SELECT pair_id, array_to_string(stok, ' ') AS src_tags, array_to_string(ttok, ' ') AS tgt_tags FROM judged_tags", "judged_tags")(lambda s, d: tagged(judged(s, d)).select("pair_id", F.array_join("stok", " ").alias("src_tags"), F.array_join("ttok", " ").alias("tgt_tags")))
add("tag_ppl", "SELECT pair_id, round(ppl, 4) AS ppl FROM tag_ppl_t", "tag_ppl_t")(lambda s, d: L.perplexity(tagged(judged(s, d)), "pair_id", "ttok", L.fit(tagged(clean(s, d)), "ttok", 3)).select("pair_id", F.round("ppl", 4).alias("ppl")))


@add("tag_order6", "SELECT pair_id, round(ppl, 4) AS ppl FROM tag_ppl6_t", "tag_ppl6_t")
def tag_order6(s, d):
    return L.perplexity(tagged(judged(s, d)), "pair_id", "ttok", L.fit(tagged(clean(s, d)), "ttok", 6)).select("pair_id", F.round("ppl", 4).alias("ppl"))


@add("tag_ppl_ratio", "SELECT pair_id, round(least(a.ppl, b.ppl) / greatest(a.ppl, b.ppl), 6) AS ratio FROM tag_ppl_s a JOIN tag_ppl_t b USING (pair_id)", "tag_ppl_s", "tag_ppl_t")
def tag_ppl_ratio(s, d):
    c, j = tagged(clean(s, d)), tagged(judged(s, d))
    a, b = (L.perplexity(j, "pair_id", f"{x}tok", L.fit(c, f"{x}tok", 3), x) for x in "st")
    return a.join(b, "pair_id").select("pair_id", r6(L.ratio("s", "t"), "ratio"))


# sentence vectors
add("sv_cosine", "SELECT pair_id, round(list_cosine_similarity(u::DOUBLE[], v::DOUBLE[]), 6) AS cosine FROM vector_pairs", "vector_pairs")(lambda s, d: C.vector_pairs(s, d).select("pair_id", r6(V.cosine("u", "v"), "cosine")))
add("sv_mean", "SELECT label, i AS dim, round(avg(x), 6) AS mean FROM (SELECT label, unnest(embedding)::DOUBLE AS x, generate_subscripts(embedding, 1) - 1 AS i FROM embeddings) GROUP BY ALL")(
    lambda s, d: C.read(s, d, "embeddings").select("label", F.posexplode("embedding").alias("dim", "x")).groupBy("label", "dim").agg(r6(F.avg(F.col("x").cast("double")), "mean"))
)
_TWO = "SELECT pair_id, v[1]::DOUBLE - u[1]::DOUBLE AS x, v[2]::DOUBLE - u[2]::DOUBLE AS y FROM vector_pairs"
add("sv_mahalanobis_2d", f"SELECT pair_id, round(sqrt((syy * (x - mx) * (x - mx) - 2 * sxy * (x - mx) * (y - my) + sxx * (y - my) * (y - my)) / (sxx * syy - sxy * sxy)), 6) AS distance FROM ({_TWO}) z, (SELECT avg(x) AS mx, avg(y) AS my, var_pop(x) AS sxx, var_pop(y) AS syy, covar_pop(x, y) AS sxy FROM ({_TWO})) m", "vector_pairs")(
    lambda s, d: (lambda p: SV.mahalanobis(p, "z", SV.fit_mahalanobis(p, "z", 0.0)).select("pair_id", r6("distance")))(stage(C.vector_pairs(s, d).select("pair_id", F.slice(SV.difference("u", "v"), 1, 2).alias("z"))))
)


def _sv_full(s, d, form="diff"):
    p = stage(C.vector_pairs(s, d).select("pair_id", "is_parallel", SV.difference("u", "v", form).alias("z")))
    return SV.mahalanobis(p, "z", SV.fit_mahalanobis(p.filter("is_parallel"), "z")).select("pair_id", "is_parallel", "distance")


add("sv_mahalanobis", None)(_sv_full)
add("sv_mahalanobis_concat", None)(lambda s, d: _sv_full(s, d, "concat"))


def trained(s, d, c=None, j=None, n=1, dim=DIM):
    """Cross-language unit vectors (words, and longer n-grams for n > 1) averaged over both sides of the judged pairs."""
    c, j = clean(s, d) if c is None else c, judged(s, d) if j is None else j
    units = c.select("pair_id", SV.units("stok", n).alias("stok"), SV.units("ttok", n).alias("ttok"))
    v = V.random_index_cross(units, dim)
    v = stage(SV.packed(v, "lang") if dim > V.WIDE else v, "sv")
    a, b = (SV.embed(j, "pair_id", f"{x}tok", v.filter(F.col("lang") == x), dim, x, n) for x in "st")
    return a.join(b, "pair_id")


add("sv_trained_cosine", None)(lambda s, d: trained(s, d, n=2).select("pair_id", V.cosine("s", "t").alias("cosine")))

for _dim in (100, 300):  # the published sizes
    add(f"sv_trained_cosine_{_dim}", None)(lambda s, d, k=_dim: trained(s, d, n=2, dim=k).select("pair_id", V.cosine("s", "t").alias("cosine")))

# frames
for _name, _beta in (("framed_cross_beta1", 1.0), ("framed_beta_half", 0.5)):
    add(_name, None)(lambda s, d, b=_beta: (lambda w: FR.score_framed(judged(s, d), "stok", "ttok", w[0], w[1], 1, w[2], w[2], b))(cross_words(s, d)).select("pair_id", "fr_p", "fr_r"))
add("framed_beta0", "SELECT pair_id, round(p, 6) AS fr_p, round(r, 6) AS fr_r FROM score_cross", "score_cross")(lambda s, d: (lambda w: FR.score_framed(judged(s, d), "stok", "ttok", w[0], w[1], 1, w[2], w[2], 0.0))(cross_words(s, d)).select("pair_id", r6("fr_p"), r6("fr_r")))


@add("framed_mono_beta1", None)
def framed_mono(s, d):
    c = clean(s, d)
    w, u = mono_words(c)
    return FR.score_framed(stage(A.translate_lexical(judged(s, d), "pair_id", "stok", t_table(c), "mt")), "mt", "ttok", w, w, 2, u, u, 1.0).select("pair_id", "fr_p", "fr_r")


@add("framed_zero_share", None)
def framed_zero(s, d):
    return QUERIES["framed_cross_beta1"](s, d).agg(F.count(F.lit(1)).alias("pairs"), F.avg((F.col("fr_p") == 0).cast("double")).alias("zero_share"))


add("frames_align", None)(lambda s, d: (lambda w: FR.aligned(judged(s, d), "stok", "ttok", w[0], w[1], w[2], w[2]))(cross_words(s, d)))
add("frames_parse", None)(lambda s, d: FR.parse(C.lines(s, d), "line_id", "tok"))

# synthetic errors
part("fr_pool", "SELECT list(token ORDER BY n DESC, token) AS pool FROM (SELECT token, count(*) AS n FROM (SELECT unnest(tok) AS token FROM lines WHERE lang = 'fr') GROUP BY token ORDER BY n DESC, token LIMIT 50)", "lines")


def pool(s, d):
    return C.lines(s, d).filter("lang = 'fr'").select(F.explode("tok").alias("token")).groupBy("token").agg(F.count(F.lit(1)).alias("n"))


def _pairs_out(df):
    return df.select("pair_id", F.array_join("stok", " ").alias("src"), F.array_join("ttok", " ").alias("tgt"), "side", "share", "target")


def _side_sql(kind: str, side: str) -> str:
    tok, other = f"{side}tok", "ttok" if side == "s" else "stok"
    share = f"({DRAW(chr(40) + chr(39) + f'{kind}:{side}:' + chr(39) + ' || pair_id' + chr(41), 9)} + 1) / 10"
    at = lambda x: f"('{x}:' || pair_id || ':' || (i - 1))"
    new, done = {
        "offset": (f"{tok}[2 : k] || {tok}[1 : 1] || {tok}[k + 1 :]", "k / n"),
        "delete": (f"list_filter({tok}, lambda x, i: {DRAW(at('d'), 100)} >= share * 100)", "1 - len(new) / n"),
        "foreign": (f"flatten(list_transform({tok}, lambda x, i: CASE WHEN {DRAW(at('f'), 100)} < share * 100 THEN [x, pool[{DRAW(at('w'), 1 << 20)} % len(pool) + 1]] ELSE [x] END))", "(len(new) - n) / len(new)"),
    }[kind]
    out = f"array_to_string(new, ' ') AS {'src' if side == 's' else 'tgt'}, array_to_string({other}, ' ') AS {'tgt' if side == 's' else 'src'}"
    return f"SELECT pair_id, {out}, '{side}' AS side, round({done}, 6) AS share, round(1 - ({done}), 6) AS target FROM (SELECT *, {new} AS new FROM (SELECT *, ceil(share * n)::INT AS k FROM (SELECT *, {share} AS share, len({tok}) AS n FROM dev_clean{', fr_pool' if kind == 'foreign' else ''})))"


for _kind, _f in (("offset", Y.offset), ("delete", Y.delete), ("foreign", None)):
    add(f"synth_{_kind}", _side_sql(_kind, "s") + " UNION ALL BY NAME " + _side_sql(_kind, "t"), "dev_clean", "fr_pool")(
        lambda s, d, f=_f: (lambda c, g: _pairs_out(g(c, "s").unionByName(g(c, "t"))))(clean(s, d, "dev"), f or (lambda c, x: Y.insert_foreign(c, x, pool(s, d))))
    )
_MISALIGNED = "SELECT a.pair_id, array_to_string(a.stok, ' ') AS src, array_to_string(b.ttok, ' ') AS tgt, 't' AS side, 1.0 AS share, 0.0 AS target FROM (SELECT *, row_number() OVER (ORDER BY pair_id) AS r, count(*) OVER () AS n FROM dev_clean) a JOIN (SELECT *, row_number() OVER (ORDER BY pair_id) AS r FROM dev_clean) b ON b.r = a.r % a.n + 1"
add("synth_misalign", _MISALIGNED, "dev_clean")(lambda s, d: _pairs_out(Y.misalign(clean(s, d, "dev"))))


def dev_set(s, d):
    """A bounded sample, which the regression of the sanity check is fitted on."""
    return memo(s, ("dev_set", d), lambda: stage(Y.sample(dev_whole(s, d)), "dev"))


def dev_whole(s, d):
    return memo(s, ("dev_whole", d), lambda: _dev_set(s, d))


def system_outputs(s, d):
    c, t = clean(s, d, "dev"), lexical(s, d)
    return Y.system_outputs(c, *(A.translate_lexical(c, "pair_id", "stok", t_table(t, k)) for k in (4, 1)))


def _dev_set(s, d):
    return stage(Y.build_dev(clean(s, d, "dev"), pool(s, d), None, outputs=system_outputs(s, d)), "dev")


for _k in (1, 4):
    part(f"best{_k}", f"SELECT s, min_by(t, (-round(p, 12), t)) AS best FROM t{_k} WHERE s <> '<null>' GROUP BY s", f"t{_k}")
    part(
        f"made{_k}",
        f"""SELECT *, len(list_intersect(list_distinct(mt), list_distinct(ttok))) / greatest(len(list_distinct(mt)), 1) AS kept
        FROM (SELECT j.pair_id, any_value(stok) AS stok, any_value(ttok) AS ttok, list(coalesce(best, s) ORDER BY i) AS mt
            FROM (SELECT pair_id, stok, ttok, unnest(stok) AS s, generate_subscripts(stok, 1) AS i FROM dev_clean) j LEFT JOIN best{_k} USING (s) GROUP BY j.pair_id)""",
        "dev_clean", f"best{_k}",
    )
_OUTPUTS = {"best_system": 4, "worst_system": 1}
_KINDS = [
    "SELECT pair_id, array_to_string(stok, ' ') AS src, array_to_string(ttok, ' ') AS tgt, 't' AS side, 0.0::DOUBLE AS share, 1.0::DOUBLE AS target FROM dev_clean",
    _MISALIGNED,
    *[_side_sql(kind, x) for kind in ("offset", "delete", "foreign") for x in "st"],
    *[f"SELECT pair_id, array_to_string(stok, ' ') AS src, array_to_string(mt, ' ') AS tgt, 't' AS side, round(1 - kept, 6) AS share, round(0.5 + kept / 2, 6) AS target FROM made{k}" for k in _OUTPUTS.values()],
]
add("synth_dev", "SELECT *, 1 AS rows FROM (" + " UNION ALL BY NAME ".join(_KINDS) + ")", "dev_clean", "fr_pool", "made4", "made1")(lambda s, d: _pairs_out(dev_whole(s, d)).withColumn("rows", F.lit(1)))
add("synth_system_outputs", " UNION ALL ".join(f"SELECT pair_id, '{n}' AS error_type, round(0.5 + kept / 2, 6) AS target FROM made{k}" for n, k in _OUTPUTS.items()), "made4", "made1")(
    lambda s, d: system_outputs(s, d).select("pair_id", "error_type", "target")
)

FEATURES = ["oc_p", "oc_r", "lex", "ppl_s", "ppl_t", "ppl_ratio", "len_ratio"]


def language_models(s, d):
    return memo(s, ("language_models", d), lambda: {x: L.fit(clean(s, d), f"{x}tok", 3) for x in "st"})


def features(s, d, rows):
    """Feature columns (larger is better) for rows (pair_id unique, stok, ttok), by models of the trusted pairs."""
    ws, wt, u = cross_words(s, d)
    out = O.score(rows, "stok", "ttok", ws, wt, 1, u, u, "oc")
    # each feature is written by itself, so that its shuffle files can go before the next one's come
    parts = [stage(lexical(s, d).score(rows, rounds=3).withColumnRenamed("score", "lex"), "feature")]
    parts += [stage(L.perplexity(rows, "pair_id", f"{x}tok", language_models(s, d)[x], f"ppl_{x}"), "feature") for x in "st"]
    for p in parts:
        out = out.join(p, "pair_id", "left")
    out = out.withColumn("ppl_ratio", L.ratio("ppl_s", "ppl_t")).withColumn("len_ratio", F.least(F.size("stok"), F.size("ttok")) / F.greatest(F.size("stok"), F.size("ttok"), F.lit(1)))
    return stage(out.withColumn("ppl_s", -F.log("ppl_s")).withColumn("ppl_t", -F.log("ppl_t")), "features")


def dev_features(s, d):
    return memo(s, ("dev_features", d), lambda: _dev_features(s, d))


def _dev_features(s, d):
    """Features of the whole development set."""
    rows = dev_whole(s, d).withColumn("pair_id", F.xxhash64("pair_id", "error_type", "side"))
    return features(s, d, stage(rows))


add("combine_l1", None)(lambda s, d: s.createDataFrame(sorted(R.fit_l1(dev_features(s, d), FEATURES).items()), "feature string, weight double"))
add("combine_cv", None)(lambda s, d: s.createDataFrame(R.cross_validate(dev_features(s, d), FEATURES), "penalty double, mse double"))
add("combine_subset", None)(lambda s, d: s.createDataFrame(sorted(R.refit_subset(dev_features(s, d), FEATURES, 0.001).items()), "feature string, weight double"))
add("combine_predict", None)(lambda s, d: R.predict(features(s, d, judged(s, d)), R.fit_l1(dev_features(s, d), FEATURES)).select("pair_id", "is_parallel", "reg_score"))

# measures
add("measure_precision_at_k", "SELECT feature, any_value(k)::BIGINT AS k, round(sum(CASE WHEN rn <= k AND is_parallel THEN 1 ELSE 0 END) / any_value(k), 6) AS precision FROM (SELECT *, row_number() OVER (PARTITION BY feature ORDER BY score DESC, pair_id) AS rn, sum(is_parallel::INT) OVER (PARTITION BY feature) AS k FROM (SELECT pair_id, is_parallel, 'oc_p' AS feature, round(p, 6) AS score FROM score_cross JOIN judged USING (pair_id) UNION ALL SELECT pair_id, is_parallel, 'oc_r', round(r, 6) FROM score_cross JOIN judged USING (pair_id))) GROUP BY feature", "score_cross", "judged")(
    lambda s, d: M.precision_at_k((lambda w: O.score(judged(s, d), "stok", "ttok", w[0], w[1], 1, w[2], w[2], "oc"))(cross_words(s, d)).select("pair_id", "is_parallel", r6("oc_p"), r6("oc_r")).unpivot(["pair_id", "is_parallel"], ["oc_p", "oc_r"], "feature", "score"))
)
_CLIP = lambda n: f"SELECT {n} AS n, sum(list_sum([least(len([y FOR y IN a IF y = x]), len([y FOR y IN b IF y = x])) FOR x IN list_distinct(a)])) AS m, sum(len(a)) AS t FROM (SELECT {GRAMS('mt', n)} AS a, {GRAMS('ttok', n)} AS b FROM translated)"


def _bleu_sql(order: int) -> str:
    clipped = " UNION ALL ".join(_CLIP(n) for n in range(1, order + 1))
    brevity = "SELECT CASE WHEN sum(len(mt)) >= sum(len(ttok)) THEN 1.0 ELSE exp(1 - sum(len(ttok)) / sum(len(mt))) END AS bp FROM translated"
    return f"SELECT round(CASE WHEN min(m) > 0 THEN 100 * any_value(bp) * exp(sum(CASE WHEN m > 0 THEN ln(m / t) END) / {order}) ELSE 0 END, 4) AS bleu FROM ({clipped}), ({brevity})"


for _name, _order in (("measure_bleu", 2), ("measure_bleu4", 4)):
    add(_name, _bleu_sql(_order), "translated")(
        lambda s, d, o=_order: M.bleu(A.translate_lexical(judged(s, d), "pair_id", "stok", t_table(clean(s, d)), "mt"), [], "mt", "ttok", o).select(F.round("bleu", 4).alias("bleu"))
    )
# result cubes: mean order values by priority, status and half of the month stand for scores by system, translator and budget; months are the
# test sets of the official cube (the first is the development set), odd and even years the two sets of the internal one
_SCORES = "SELECT o_orderpriority AS system, o_orderstatus AS mt, CASE WHEN day(o_orderdate) <= 15 THEN '10M' ELSE '100M' END AS budget, {}, round(avg(o_totalprice / 10000), 4) AS bleu FROM orders GROUP BY ALL"
_OFFICIAL = "(" + _SCORES.format("month(o_orderdate) AS test_set, CASE WHEN month(o_orderdate) = 1 THEN 'dev' ELSE 'test' END AS split") + ") AS c"
_INTERNAL = "(" + _SCORES.format("CASE WHEN year(o_orderdate) % 2 = 1 THEN 'dev' ELSE 'test' END AS split") + ") AS c"


def _cube(s, d, **sets):
    budget = F.when(F.dayofmonth("o_orderdate") <= 15, "10M").otherwise("100M")
    keys = [F.col("o_orderpriority").alias("system"), F.col("o_orderstatus").alias("mt"), budget.alias("budget"), *[c.alias(k) for k, c in sets.items()]]
    return C.read(s, d, "orders").groupBy(*keys).agg(F.round(F.avg(F.col("o_totalprice") / 10000), 4).alias("bleu"))


def official(s, d):
    month = F.month("o_orderdate")
    return _cube(s, d, test_set=month, split=F.when(month == 1, "dev").otherwise("test"))


def internal(s, d):
    return _cube(s, d, split=F.when(F.year("o_orderdate") % 2 == 1, "dev").otherwise("test"))


add("measure_averages", f"SELECT system, mt, budget, round(avg(bleu), 4) AS average FROM {_OFFICIAL} WHERE split <> 'dev' GROUP BY GROUPING SETS ((system, mt, budget), (system, budget), (system))")(lambda s, d: M.averages(official(s, d)).select("system", "mt", "budget", F.round("average", 4).alias("average")))
add("measure_ranks", f"SELECT *, rank() OVER w AS rank, max(bleu) OVER (PARTITION BY mt, budget, split) AS best, rank() OVER w <= 10 AS top10 FROM {_INTERNAL} WINDOW w AS (PARTITION BY mt, budget, split ORDER BY bleu DESC)")(lambda s, d: M.ranks(internal(s, d), ["mt", "budget", "split"]))
for _name, _pairs in (("measure_novelty_gain", [("5-LOW", "4-NOT SPECIFIED"), ("3-MEDIUM", "2-HIGH")]), ("measure_regression_loss", [("2-HIGH", "1-URGENT")])):
    _cond = " OR ".join(f"(a.system = '{x}' AND b.system = '{y}')" for x, y in _pairs)
    add(_name, f"SELECT a.mt, a.budget, round(avg(b.bleu - a.bleu), 4) AS difference FROM {_INTERNAL[:-1]}a JOIN {_INTERNAL[:-1]}b ON a.mt = b.mt AND a.budget = b.budget AND a.split = b.split AND ({_cond}) GROUP BY ALL")(lambda s, d, p=_pairs: M.mean_difference(internal(s, d), s.createDataFrame(p, "first string, second string")).select("mt", "budget", F.round("difference", 4).alias("difference")))
