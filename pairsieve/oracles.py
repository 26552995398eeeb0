"""DuckDB twins, built from named parts; ``WITH`` parts are listed in the order they need each other."""

from __future__ import annotations

from pairsieve.functions.text import EMAIL, TOKEN, WEB

#: RE2 has no numbered class for digits beyond ASCII, so both engines use the same plain pattern.
TOK = lambda c: f"regexp_extract_all(lower({c}), '{TOKEN}')"
MASK = lambda c: f"regexp_replace(regexp_replace({c}, '{EMAIL}', '<addr>', 'g'), '{WEB}', '<addr>', 'g')"
STRIP = lambda c: f"trim(regexp_replace(regexp_replace({c}, '<addr>|[0-9]|\\p{{P}}|\\p{{S}}', ' ', 'g'), '\\s+', ' ', 'g'))"
DRAW = lambda c, m: f"(('0x' || substr(md5({c}::VARCHAR), 1, 8))::BIGINT % {m})"
NUMS = lambda c: f"regexp_extract_all({c}, '[0-9]+')"
SHARE = lambda a, b: f"CASE WHEN len({a}) = 0 THEN 1.0 ELSE list_sum([least(len([y FOR y IN {a} IF y = x]), len([y FOR y IN {b} IF y = x])) FOR x IN list_distinct({a})]) / len({a}) END"
GRAMS = lambda t, n: f"[array_to_string({t}[i : i + {n - 1}], ' ') FOR i IN range(1, len({t}) - {n - 2})]"

PARTS = {
    "lines": f"""SELECT *, {TOK('line')} AS tok, doc_id * 1000000 + pos AS line_id FROM (
        SELECT doc_id, lang, source, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS pos FROM documents WHERE text IS NOT NULL)""",
    "lag_pairs": "SELECT line_id AS pair_id, line AS src, tgt FROM (SELECT *, lead(line) OVER (PARTITION BY doc_id ORDER BY pos) AS tgt FROM lines) WHERE tgt IS NOT NULL",
    "turn_pairs": "SELECT u.conv_id * 1000 + u.turn AS pair_id, u.text AS src, a.text AS tgt FROM conversations u JOIN conversations a ON a.conv_id = u.conv_id AND a.turn = u.turn + 1 WHERE u.role = 'user' AND a.role = 'assistant'",
    "types": "SELECT lang, t, count(*) AS n FROM (SELECT lang, unnest(tok) AS t FROM lines WHERE lang IN ('de', 'en')) GROUP BY ALL",
    "ranked_types": "SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n DESC, t) AS rank FROM types",
    "lexicon": "SELECT d.t AS src_tok, e.t AS tgt_tok, d.rank FROM ranked_types d JOIN ranked_types e ON e.lang = 'en' AND e.rank = (d.rank - 1) % (SELECT max(rank) FROM ranked_types WHERE lang = 'en') + 1 WHERE d.lang = 'de'",
    "cipher_src": f"SELECT src, min(line_id) AS pair_id, string_split(src, ' ') AS tok, {DRAW('src', 10)} AS fold FROM (SELECT line_id, array_to_string(tok, ' ') AS src FROM lines WHERE lang = 'de' AND len(tok) BETWEEN 5 AND 150) GROUP BY src",
    "cipher_pairs": "SELECT pair_id, any_value(src) AS src, string_agg(tgt_tok, ' ' ORDER BY i) AS tgt, CASE WHEN any_value(fold) < 8 THEN 'train' WHEN any_value(fold) = 8 THEN 'dev' ELSE 'test' END AS split FROM (SELECT pair_id, src, fold, unnest(tok) AS src_tok, generate_subscripts(tok, 1) AS i FROM cipher_src) JOIN lexicon USING (src_tok) GROUP BY pair_id",
    "german": "SELECT line_id, tok, image, row_number() OVER (ORDER BY line_id) AS rn, count(*) OVER () AS n_all FROM (SELECT line_id, any_value(tok) AS tok, list(tgt_tok ORDER BY i) AS image FROM (SELECT line_id, tok, unnest(tok) AS src_tok, generate_subscripts(tok, 1) AS i FROM lines WHERE lang = 'de' AND len(tok) BETWEEN 5 AND 150) JOIN lexicon USING (src_tok) GROUP BY line_id)",
    "foreign_lines": "SELECT tok AS foreign_tok, row_number() OVER (ORDER BY line_id) AS fn, count(*) OVER () AS m_all FROM lines WHERE lang IN ('fr', 'es') AND len(tok) BETWEEN 5 AND 150",
    "crawl_kinds": f"SELECT g.*, p.image AS partner, f.foreign_tok, {DRAW('g.line_id', 100)} AS d, list_filter(g.image, lambda x, i: {DRAW(chr(40) + 'g.line_id || ' + chr(39) + ':' + chr(39) + ' || (i - 1)' + chr(41), 100)} >= 50) AS kept FROM german g JOIN german p ON p.rn = (g.rn + 96) % g.n_all + 1 LEFT JOIN foreign_lines f ON f.fn = g.rn % f.m_all + 1",
    "crawl_pairs": """SELECT line_id AS pair_id, array_to_string(CASE WHEN kind = 'digits' THEN tok || ['12', '7', '3'] ELSE tok END, ' ') AS src,
        array_to_string(coalesce(CASE kind WHEN 'misaligned' THEN partner WHEN 'wrong_language' THEN foreign_tok WHEN 'copy' THEN tok WHEN 'digits' THEN image || ['99', '8', '3'] WHEN 'deletion' THEN kept
            WHEN 'offset' THEN image[len(image) // 2 + 1 :] || image[1 : len(image) // 2] WHEN 'over_long' THEN flatten([image FOR i IN range(ceil(160 / len(image))::INT)]) ELSE image END, tok), ' ') AS tgt,
        kind = 'none' AS is_parallel, kind AS error_type, CASE kind WHEN 'none' THEN 0.0 WHEN 'deletion' THEN round(1 - len(kept) / len(image), 6) ELSE 1.0 END AS severity
        FROM (SELECT *, CASE WHEN d < 31 THEN 'none' WHEN d < 51 THEN 'misaligned' WHEN d < 61 THEN 'wrong_language' WHEN d < 69 THEN 'copy' WHEN d < 77 THEN 'digits' WHEN d < 87 THEN 'deletion' WHEN d < 95 THEN 'offset' ELSE 'over_long' END AS kind FROM crawl_kinds)""",
    "passage_pairs": f"""SELECT item_id, line_id, b.text AS src, line AS tgt, instr(line, b.text) > 0 AS is_parallel FROM (
        SELECT item_id, line_id, count(*) AS n FROM (SELECT item_id, unnest(list_distinct(list_filter({TOK('text')}, lambda x: length(x) >= 5))) AS w FROM benchmark) i
        JOIN (SELECT line_id, unnest(list_distinct(list_filter(tok, lambda x: length(x) >= 5))) AS w FROM lines) l USING (w) GROUP BY ALL HAVING count(*) >= 3) JOIN lines USING (line_id) JOIN benchmark b USING (item_id)""",
    "vector_pairs": "SELECT a.vec_id AS pair_id, a.embedding AS u, b.embedding AS v, a.label = b.label AS is_parallel FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1 WHERE a.vec_id % 2 = 0",
    "keyed": f"SELECT *, {STRIP('msrc')} AS ssrc, {STRIP('mtgt')} AS stgt FROM (SELECT *, {MASK('src')} AS msrc, {MASK('tgt')} AS mtgt FROM lag_pairs)",
    "numbered": f"SELECT *, {SHARE(NUMS('src'), NUMS('tgt'))} > 0.5 AND {SHARE(NUMS('tgt'), NUMS('src'))} > 0.5 AS num_ok, len({TOK('src')}) <= 150 AND len({TOK('tgt')}) <= 150 AS len_ok FROM keyed",
    "step1": "SELECT * FROM numbered QUALIFY row_number() OVER (PARTITION BY msrc, mtgt ORDER BY pair_id) = 1",
    "step2": "SELECT * FROM step1 WHERE msrc <> mtgt",
    "step3": "SELECT * FROM step2 WHERE num_ok",
    "step4": "SELECT * FROM step3 QUALIFY row_number() OVER (PARTITION BY ssrc, stgt ORDER BY pair_id) = 1",
    "step5": "SELECT * FROM step4 WHERE ssrc <> stgt",
    "step6": "SELECT * FROM step5 WHERE len_ok",
    "scored": f"SELECT pair_id, src, tgt, {DRAW(chr(40) + chr(39) + '0:' + chr(39) + ' || pair_id' + chr(41), 1 << 31)} / 2147483648.0 AS score FROM step6",
    "ranked": "SELECT *, row_number() OVER (ORDER BY score DESC, pair_id) AS rank FROM scored",
}
NEEDS = {
    "lines": (), "lag_pairs": ("lines",), "turn_pairs": (), "types": ("lines",), "ranked_types": ("types",), "lexicon": ("ranked_types",), "cipher_src": ("lines",), "cipher_pairs": ("cipher_src", "lexicon"),
    "german": ("lines", "lexicon"), "foreign_lines": ("lines",), "crawl_kinds": ("german", "foreign_lines"), "crawl_pairs": ("crawl_kinds",), "passage_pairs": ("lines",), "vector_pairs": (), "keyed": ("lag_pairs",), "numbered": ("keyed",),
    "step1": ("numbered",), "step2": ("step1",), "step3": ("step2",), "step4": ("step3",), "step5": ("step4",), "step6": ("step5",), "scored": ("step6",), "ranked": ("scored",),
}


def part(name: str, sql: str, *needs: str) -> str:
    """Register a further part."""
    PARTS[name], NEEDS[name] = sql, needs
    return name


def twin(select: str, *needs: str) -> str:
    """``select`` after the parts it needs, each once."""
    seen: dict[str, None] = {}

    def visit(n: str) -> None:
        for m in NEEDS[n]:
            visit(m)
        seen.setdefault(n)

    for n in needs:
        visit(n)
    return ("WITH " + ",\n".join(f"{n} AS MATERIALIZED ({PARTS[n]})" for n in seen) + "\n" if seen else "") + select
