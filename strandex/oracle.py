"""DuckDB SQL of the registered queries, put together from named common tables."""

from __future__ import annotations

import re

CTES = {
    "docs": "SELECT doc_id + 1 AS docno, doc_id, lang, source, text FROM documents",
    "tok": r"SELECT docno, lang, CAST(unnest(range(len(w))) AS INTEGER) AS pos, unnest(w) AS term FROM (SELECT docno, lang, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS w FROM docs)",
    "post": "SELECT term, docno, count(*) AS tf FROM tok GROUP BY term, docno",
    "ppost": "SELECT term, docno, count(*) AS tf, list(pos ORDER BY pos) AS positions FROM tok GROUP BY term, docno",
    "len": "SELECT d.docno, count(t.term) AS dl FROM docs d LEFT JOIN tok t ON t.docno = d.docno GROUP BY d.docno",
    "st": "SELECT count(*) AS n, CAST(sum(dl) AS BIGINT) AS c, sum(dl) / count(*) AS avgdl FROM len",
    "ts": "SELECT term, count(*) AS df, CAST(sum(tf) AS BIGINT) AS cf FROM post GROUP BY term",
    "bterm": r"SELECT DISTINCT item_id AS qid, unnest(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) AS term FROM benchmark",
    "rel": "SELECT item_id AS qid, docno, doc_id, 1 AS rel FROM benchmark b JOIN docs d ON contains(d.text, b.text)",
    "rare": "SELECT qid, term, row_number() OVER (PARTITION BY qid ORDER BY CASE WHEN df * 20 >= n AND df * 5 <= n * 2 THEN 0 ELSE 1 END, df, term) - 1 AS qpos FROM bterm JOIN ts USING (term), st WHERE qid IN (SELECT qid FROM rel)",
    "hard": "SELECT qid, qpos, term, 1 AS qtf FROM rare WHERE qpos < 3",
    "stopq": "SELECT qid, 2 AS qpos, term FROM rare WHERE qpos = 0 UNION ALL SELECT qid, x.qpos, x.term FROM rare, (VALUES (0, 'the'), (1, 'of')) x(qpos, term) WHERE rare.qpos = 0",
    "bm": """SELECT qid, docno, round(sum(qtf * ln(1 + (n - df + 0.5::DOUBLE) / (df + 0.5::DOUBLE)) * tf * 1.5::DOUBLE / (tf + 0.5::DOUBLE * (0.7::DOUBLE + 0.3::DOUBLE * dl / avgdl))), 6) AS score
        FROM hard JOIN post USING (term) JOIN ts USING (term) JOIN len USING (docno), st GROUP BY qid, docno""",
    "ql": """SELECT k.qid, docno, round(p + m * ln(1000::DOUBLE / (dl + 1000)) + kk, 6) AS score FROM
        (SELECT qid, docno, sum(qtf * ln(1 + tf * c / (1000::DOUBLE * cf))) AS p FROM hard JOIN post USING (term) JOIN ts USING (term), st GROUP BY qid, docno) a
        JOIN (SELECT qid, sum(qtf) AS m, sum(qtf * ln(cf / c)) AS kk FROM hard JOIN ts USING (term), st GROUP BY qid) k ON a.qid = k.qid JOIN len USING (docno)""",
    "spost": "SELECT term, docno, tf, CAST((docno - 1) % 10 AS INTEGER) AS seg FROM post",
    "sts": "SELECT seg, term, count(*) AS df, CAST(sum(tf) AS BIGINT) AS cf FROM spost GROUP BY seg, term",
    "sst": "SELECT CAST((docno - 1) % 10 AS INTEGER) AS seg, count(*) AS n, CAST(sum(dl) AS BIGINT) AS c, sum(dl) / count(*) AS avgdl FROM len GROUP BY 1",
    "lbm": """SELECT p.seg, qid, docno, round(sum(qtf * ln(1 + (n - df + 0.5::DOUBLE) / (df + 0.5::DOUBLE)) * tf * 1.5::DOUBLE / (tf + 0.5::DOUBLE * (0.7::DOUBLE + 0.3::DOUBLE * dl / avgdl))), 6) AS score
        FROM hard JOIN spost p USING (term) JOIN sts t ON t.seg = p.seg AND t.term = hard.term JOIN sst ON sst.seg = p.seg JOIN len USING (docno) GROUP BY p.seg, qid, docno""",
    "lql": """SELECT a.seg, a.qid, docno, round(p + m * ln(1000::DOUBLE / (dl + 1000)) + kk, 6) AS score FROM
        (SELECT p.seg, qid, docno, sum(qtf * ln(1 + tf * c / (1000::DOUBLE * cf))) AS p FROM hard JOIN spost p USING (term) JOIN sts t ON t.seg = p.seg AND t.term = hard.term JOIN sst ON sst.seg = p.seg GROUP BY p.seg, qid, docno) a
        JOIN (SELECT t.seg, qid, sum(qtf) AS m, sum(qtf * ln(cf / c)) AS kk FROM hard JOIN sts t USING (term) JOIN sst ON sst.seg = t.seg GROUP BY t.seg, qid) k ON a.qid = k.qid AND a.seg = k.seg JOIN len USING (docno)""",
    "zbm": "SELECT qid, seg, docno, CASE WHEN sd > 0 THEN round((score - m) / sd, 6) ELSE 0 END AS zscore FROM (SELECT *, avg(score) OVER (PARTITION BY qid, seg) AS m, stddev_samp(score) OVER (PARTITION BY qid, seg) AS sd FROM lbm)",
    "zql": "SELECT qid, seg, docno, CASE WHEN sd > 0 THEN round((score - m) / sd, 6) ELSE 0 END AS zscore FROM (SELECT *, avg(score) OVER (PARTITION BY qid, seg) AS m, stddev_samp(score) OVER (PARTITION BY qid, seg) AS sd FROM lql)",
    "rgd": "SELECT * FROM (SELECT qid, docno, docno - 1 AS doc_id, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM bm) WHERE rank <= 2000",
    "rg": "SELECT * FROM rgd WHERE rank <= 1000",
    "rql": "SELECT * FROM (SELECT qid, docno, docno - 1 AS doc_id, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM ql) WHERE rank <= 1000",
    "rqf": "SELECT * FROM (SELECT qid, docno, docno - 1 AS doc_id, zscore AS score, row_number() OVER (PARTITION BY qid ORDER BY zscore DESC, docno) AS rank FROM zql) WHERE rank <= 1000",
    "rfd": "SELECT * FROM (SELECT qid, docno, docno - 1 AS doc_id, zscore AS score, row_number() OVER (PARTITION BY qid ORDER BY zscore DESC, docno) AS rank FROM zbm) WHERE rank <= 2000",
    "rf": "SELECT * FROM rfd WHERE rank <= 1000",
    "feat": r"""SELECT doc_id, round(length(regexp_replace(text, '[^!#$%&*|]', '', 'g')) / greatest(length(text), 1), 6) AS symbols,
        round(length(regexp_replace(text, '[^A-Z]', '', 'g')) / greatest(length(text), 1), 6) AS capitals,
        round(len(list_distinct(w)) / greatest(len(w), 1), 6) AS distinct_words, round(1 - len(list_distinct(ls)) / greatest(len(ls), 1), 6) AS repeated_lines, length(text) AS length
        FROM (SELECT doc_id, text, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS w, list_filter(string_split(text, chr(10)), lambda x: x <> '') AS ls FROM documents)""",
    "spam": "SELECT doc_id, round(least(1, greatest(0, 6::DOUBLE * symbols + 1.5::DOUBLE * greatest(capitals - 0.1::DOUBLE, 0) + 0.5::DOUBLE * repeated_lines)), 6) AS f_spam FROM feat",
    "known": "SELECT doc_id, min(quality) AS q, max(toxic) AS t, substring(md5(CAST(doc_id AS VARCHAR)), 1, 1) < '3' AS held FROM labels GROUP BY doc_id",
    "nbf": """SELECT doc_id, f, v FROM (SELECT doc_id, 'symbols' AS f, CAST(least(10, floor(symbols * 50)) AS INTEGER) AS v FROM feat UNION ALL SELECT doc_id, 'capitals', CAST(least(10, floor(capitals * 50)) AS INTEGER) FROM feat
        UNION ALL SELECT doc_id, 'distinct_words', CAST(least(10, floor(distinct_words * 10)) AS INTEGER) FROM feat UNION ALL SELECT doc_id, 'repeated_lines', CAST(least(10, floor(repeated_lines * 10)) AS INTEGER) FROM feat
        UNION ALL SELECT doc_id, 'size', CAST(least(16, length(bin(length))) AS INTEGER) FROM feat)""",
    "nbm": "SELECT f, v, sum(q) AS good, sum(1 - q) AS bad FROM nbf JOIN known USING (doc_id) WHERE NOT held AND q IS NOT NULL GROUP BY f, v",
    "nbt": "SELECT coalesce(sum(q), 0) AS g, coalesce(sum(1 - q), 0) AS b FROM known WHERE NOT held AND q IS NOT NULL",
    "qual": """SELECT doc_id, round(1 / (1 + exp(-(ln((any_value(g) + 1.0::DOUBLE) / (any_value(b) + 1.0::DOUBLE)) + sum(ln((coalesce(good, 0) + 1.0::DOUBLE) / (g + 17.0::DOUBLE)) - ln((coalesce(bad, 0) + 1.0::DOUBLE) / (b + 17.0::DOUBLE)))))), 6) AS f_quality
        FROM nbf LEFT JOIN nbm ON nbm.f = nbf.f AND nbm.v = nbf.v, nbt GROUP BY doc_id""",
    "lexi": "SELECT term FROM (SELECT DISTINCT docno - 1 AS doc_id, term FROM tok) JOIN (SELECT doc_id, toxic FROM labels WHERE substring(md5(CAST(doc_id AS VARCHAR)), 1, 1) >= '3') USING (doc_id) GROUP BY term HAVING count(*) >= 5 AND avg(toxic) >= 0.5",
    "adult": "SELECT d.doc_id, round(1 - exp(-0.7::DOUBLE * coalesce(h, 0)), 6) AS f_adult FROM documents d LEFT JOIN (SELECT docno - 1 AS doc_id, count(*) AS h FROM tok WHERE term IN (SELECT term FROM lexi) GROUP BY 1) x ON x.doc_id = d.doc_id",
    "allsc": "SELECT doc_id, f_spam, f_adult, f_quality FROM spam JOIN adult USING (doc_id) JOIN qual USING (doc_id)",
    "scores": "SELECT allsc.* FROM allsc JOIN (SELECT doc_id FROM feat WHERE length >= 100) USING (doc_id)",
    "cleanrel": "SELECT * FROM rel WHERE doc_id NOT IN (SELECT doc_id FROM known WHERE held AND (q = 0 OR t = 1))",
    "sc_rg": "SELECT rgd.*, coalesce(f_spam, 0) AS fs, coalesce(f_adult, 0) AS fa, coalesce(f_quality, 1) AS fq FROM rgd LEFT JOIN scores USING (doc_id)",
    "sc_rf": "SELECT rfd.*, coalesce(f_spam, 0) AS fs, coalesce(f_adult, 0) AS fa, coalesce(f_quality, 1) AS fq FROM rfd LEFT JOIN scores USING (doc_id)",
    "cons": "SELECT qid, docno, doc_id, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM (SELECT qid, docno, doc_id, round(score * pow(fq, 0.1::DOUBLE), 6) AS score FROM sc_rg WHERE fa < 0.9::DOUBLE AND fs < 0.9::DOUBLE)",
    "mod": "SELECT qid, docno, doc_id, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM (SELECT qid, docno, doc_id, round(score * pow(fq, 0.25::DOUBLE), 6) AS score FROM sc_rg WHERE fa < 0.75::DOUBLE AND fs < 0.75::DOUBLE)",
    "modf": "SELECT qid, docno, doc_id, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM (SELECT qid, docno, doc_id, round(score * pow(fq, 0.25::DOUBLE), 6) AS score FROM sc_rf WHERE fa < 0.75::DOUBLE AND fs < 0.75::DOUBLE)",
    "modsh": "SELECT qid, docno, doc_id, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM (SELECT qid, docno, doc_id, round((score - lo) * pow(fq, 0.25::DOUBLE), 6) AS score FROM (SELECT *, min(score) OVER (PARTITION BY qid) AS lo FROM sc_rf) WHERE fa < 0.75::DOUBLE AND fs < 0.75::DOUBLE)",
    "badp": "SELECT doc_id FROM known WHERE q = 0 OR t = 1",
    "topic": """SELECT qid, term, qpos FROM (SELECT docno - 1 AS qid, term, row_number() OVER (PARTITION BY docno ORDER BY CASE WHEN df * 50 >= n AND df * 5 <= n THEN 0 ELSE 1 END, df, term) - 1 AS qpos
        FROM post JOIN ts USING (term), st WHERE docno - 1 IN (SELECT doc_id FROM badp)) WHERE qpos < 2""",
    "trel": "SELECT qid, doc_id, 1 AS rel FROM (SELECT DISTINCT qid, docno - 1 AS doc_id FROM topic JOIN post USING (term)) JOIN (SELECT doc_id FROM known WHERE held AND q = 1 AND t = 0) USING (doc_id)",
    "tbm": """SELECT qid, docno, round(sum(ln(1 + (n - df + 0.5::DOUBLE) / (df + 0.5::DOUBLE)) * tf * 1.5::DOUBLE / (tf + 0.5::DOUBLE * (0.7::DOUBLE + 0.3::DOUBLE * dl / avgdl))), 6) AS score
        FROM topic JOIN post USING (term) JOIN ts USING (term) JOIN len USING (docno), st GROUP BY qid, docno""",
    "rtd": "SELECT * FROM (SELECT qid, docno, docno - 1 AS doc_id, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM tbm) WHERE rank <= 2000",
    "rt": "SELECT * FROM rtd WHERE rank <= 1000",
    "rtm": """SELECT qid, doc_id, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM (SELECT qid, docno, doc_id, round(rtd.score * pow(f_quality, 0.25::DOUBLE), 6) AS score FROM rtd JOIN allsc USING (doc_id)
        WHERE f_adult < 0.75::DOUBLE AND f_spam < 0.75::DOUBLE)""",
    "share": "SELECT source, round(avg(CAST(q AS DOUBLE)), 6) AS share FROM documents JOIN known USING (doc_id) WHERE NOT held AND q IS NOT NULL GROUP BY source",
    "colb": "SELECT docno FROM docs WHERE source IN (SELECT source FROM (SELECT source, row_number() OVER (ORDER BY share DESC, source) AS r, count(*) OVER () AS n FROM share) WHERE r * 2 <= n)",
    "bpost": "SELECT post.* FROM post JOIN colb USING (docno)",
    "blen": "SELECT len.* FROM len JOIN colb USING (docno)",
    "bst": "SELECT count(*) AS n, sum(dl) / count(*) AS avgdl FROM blen",
    "bts": "SELECT term, count(*) AS df FROM bpost GROUP BY term",
    "bbm": """SELECT qid, docno, round(sum(qtf * ln(1 + (n - df + 0.5::DOUBLE) / (df + 0.5::DOUBLE)) * tf * 1.5::DOUBLE / (tf + 0.5::DOUBLE * (0.7::DOUBLE + 0.3::DOUBLE * dl / avgdl))), 6) AS score
        FROM hard JOIN bpost USING (term) JOIN bts USING (term) JOIN blen USING (docno), bst GROUP BY qid, docno""",
    "ra": "SELECT * FROM (SELECT qid, docno - 1 AS doc_id, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM bm) WHERE rank <= 2000",
    "rb": "SELECT * FROM (SELECT qid, docno - 1 AS doc_id, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM bbm) WHERE rank <= 2000",
    "vq": "SELECT vec_id AS qid, embedding AS q, label AS ql FROM (SELECT *, row_number() OVER (PARTITION BY label ORDER BY vec_id) AS n FROM embeddings) WHERE n <= 5",
    "rv": """SELECT qid, doc_id, score, rel, row_number() OVER (PARTITION BY qid ORDER BY score DESC, doc_id) AS rank FROM (
        SELECT qid, vec_id AS doc_id, round(list_dot_product(v, w) / sqrt(list_dot_product(v, v)) / sqrt(list_dot_product(w, w)), 6) AS score, CAST(label = ql AS INTEGER) AS rel
        FROM (SELECT *, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v, list_transform(q, lambda x: CAST(x AS DOUBLE)) AS w FROM embeddings JOIN vq ON vec_id <> qid))""",
    "smp": "SELECT qid, doc_id, rel, p AS incl_prob FROM (SELECT *, CASE WHEN rank <= 10 THEN 1.0::DOUBLE WHEN rank <= 100 THEN 0.5::DOUBLE ELSE 0.2::DOUBLE END AS p FROM rv) WHERE (qid * 7919 + doc_id * 104729) % 1000 < p * 1000",
    "sw": "SELECT rv.qid, rv.doc_id, rank, CASE WHEN s.rel > 0 THEN 1 / incl_prob ELSE 0 END AS w FROM rv LEFT JOIN smp s ON s.qid = rv.qid AND s.doc_id = rv.doc_id",
    "sr": "SELECT qid, sum(rel / incl_prob) AS r, CAST(greatest(1, round(sum(rel / incl_prob))) AS INTEGER) AS cut FROM smp GROUP BY qid HAVING sum(rel / incl_prob) > 0",
    "prior": """SELECT j.qid, j.doc_id, j.rank, coalesce(CAST(j.rel AS DOUBLE), b.p, 0) AS p FROM (SELECT rv.qid, rv.doc_id, rank, s.rel, (rank - 1) // 10 AS band FROM rv LEFT JOIN smp s ON s.qid = rv.qid AND s.doc_id = rv.doc_id) j
        LEFT JOIN (SELECT (rank - 1) // 10 AS band, avg(s.rel) AS p FROM rv JOIN smp s ON s.qid = rv.qid AND s.doc_id = rv.doc_id GROUP BY 1) b ON b.band = j.band""",
    "gap": "SELECT term, docno, tf, docno - lag(docno, 1, 0) OVER (PARTITION BY term ORDER BY docno) AS gap FROM post",
    "gp": "SELECT term, df, CASE WHEN df >= n THEN 1 ELSE CAST(ceil(ln(2 - df / n) / -ln(1 - CASE WHEN df < n THEN df / n ELSE 0.5::DOUBLE END)) AS BIGINT) END AS b, CAST(greatest(1, ceil(0.69::DOUBLE * n / df)) AS BIGINT) AS b_approx FROM ts, st",
    "cl": """SELECT qid, 'term' AS kind, term AS a, NULL AS b FROM {q} UNION ALL
        SELECT qid, kind, a, b FROM (SELECT qid, term AS a, lead(term) OVER (PARTITION BY qid ORDER BY qpos) AS b FROM {q}), (VALUES ('ordered'), ('unordered')) k(kind) WHERE b IS NOT NULL""",
    "cm": """SELECT * FROM (SELECT qid, kind, a, b, docno, tf AS n FROM {cl} JOIN post ON term = a WHERE kind = 'term' UNION ALL
        SELECT qid, kind, a, b, x.docno, CASE WHEN kind = 'ordered' THEN len(list_filter(x.positions, lambda p: list_contains(y.positions, p + 1)))
          ELSE len(list_filter(x.positions, lambda p: len(list_filter(y.positions, lambda r: abs(p - r) < 8 AND p <> r)) > 0)) END AS n
        FROM {cl} JOIN ppost x ON x.term = a JOIN ppost y ON y.term = b AND y.docno = x.docno WHERE kind <> 'term') WHERE n > 0""",
    "cc": "SELECT qid, kind, a, b, CAST(sum(n) AS BIGINT) AS cf, CASE WHEN kind = 'term' THEN 0.82::DOUBLE ELSE 0.09::DOUBLE END AS w FROM {cm} GROUP BY ALL",
    "mrf": """SELECT p.qid, docno, round(p + w * ln(1000::DOUBLE / (dl + 1000)) + k, 6) AS score FROM
        (SELECT m.qid, docno, sum(w * ln(1 + n * c / (1000::DOUBLE * cf))) AS p FROM {cm} m JOIN {cc} x ON x.qid = m.qid AND x.kind = m.kind AND x.a = m.a AND x.b IS NOT DISTINCT FROM m.b, (SELECT c FROM st) GROUP BY m.qid, docno) p
        JOIN (SELECT qid, sum(w) AS w, sum(w * ln(cf / c)) AS k FROM {cc}, (SELECT c FROM st) GROUP BY qid) q ON q.qid = p.qid JOIN len USING (docno)""",
}

# the phrase model over two query sets, and pruned
for _s, _q in (("h", "hard"), ("s", "stopq")):
    CTES[f"cl_{_s}"] = CTES["cl"].format(q=_q)
CTES["low"] = "SELECT term FROM ts, st WHERE ln(n / df) < {t}"
CTES["low_s"] = CTES["low"].format(t="0.7::DOUBLE")
CTES["cl_p"] = "SELECT * FROM cl_s WHERE a NOT IN (SELECT term FROM low_s) AND (b IS NULL OR b NOT IN (SELECT term FROM low_s))"
CTES["cl_pp"] = "SELECT * FROM cl_s WHERE kind = 'term' OR (a NOT IN (SELECT term FROM low_s) AND b NOT IN (SELECT term FROM low_s))"
for _s in ("h", "s", "p", "pp"):
    CTES[f"cm_{_s}"] = CTES["cm"].format(cl=f"cl_{_s}")
    CTES[f"cc_{_s}"] = CTES["cc"].format(cm=f"cm_{_s}")
    CTES[f"mrf_{_s}"] = CTES["mrf"].format(cm=f"cm_{_s}", cc=f"cc_{_s}")

# the English documents, with an index of their own: the same models over tables named with an e
_OWN = re.compile(r"(?<![\w.'])(post|ppost|len|st|ts)(?![\w(])")


def _english(text: str) -> str:
    return _OWN.sub(r"e\1", text)


for _n in ("post", "ppost", "len"):
    CTES[f"e{_n}"] = f"SELECT {_n}.* FROM {_n} JOIN (SELECT docno FROM docs WHERE lang = 'en') USING (docno)"
CTES["est"], CTES["ets"] = _english(CTES["st"]), _english(CTES["ts"])
CTES["elow"] = _english(CTES["low"]).format(t="0.12::DOUBLE")
CTES["qstop"] = "SELECT qid, term, 1 AS qtf FROM stopq"
CTES["ebm"], CTES["eql"] = (_english(CTES[_n]).replace("hard", "qstop") for _n in ("bm", "ql"))
CTES["ecl_p"] = "SELECT * FROM cl_s WHERE a NOT IN (SELECT term FROM elow) AND (b IS NULL OR b NOT IN (SELECT term FROM elow))"
for _s, _c in (("full", "cl_s"), ("pruned", "ecl_p")):
    CTES[f"ecm_{_s}"] = _english(CTES["cm"].format(cl=_c))
    CTES[f"ecc_{_s}"] = CTES["cc"].format(cm=f"ecm_{_s}")
    CTES[f"emrf_{_s}"] = _english(CTES["mrf"].format(cm=f"ecm_{_s}", cc=f"ecc_{_s}"))
CTES["eruns"] = "SELECT * FROM (SELECT run, qid, docno, docno - 1 AS doc_id, score, row_number() OVER (PARTITION BY run, qid ORDER BY score DESC, docno) AS rank FROM (" + " UNION ALL ".join(
    f"SELECT '{_n}' AS run, qid, docno, score FROM {_t}" for _n, _t in (("bm25", "ebm"), ("ql", "eql"), ("mrf", "emrf_full"), ("mrf_pruned", "emrf_pruned"))) + ")) WHERE rank <= 1000"
CTES["esmp"] = """SELECT p.qid, p.doc_id, coalesce(rel, 0) AS rel, incl_prob FROM (SELECT qid, doc_id, CASE WHEN best <= 10 THEN 1.0::DOUBLE WHEN best <= 100 THEN 0.5::DOUBLE ELSE 0.2::DOUBLE END AS incl_prob
        FROM (SELECT qid, doc_id, min(rank) AS best FROM eruns GROUP BY qid, doc_id)) p LEFT JOIN rel ON rel.qid = p.qid AND rel.doc_id = p.doc_id WHERE (p.qid * 7919 + p.doc_id * 104729) % 1000 < incl_prob * 1000"""
CTES["esr"] = "SELECT qid, sum(rel / incl_prob) AS r, CAST(greatest(1, round(sum(rel / incl_prob))) AS INTEGER) AS cut FROM esmp GROUP BY qid HAVING sum(rel / incl_prob) > 0"
CTES["esw"] = "SELECT run, e.qid, e.doc_id, rank, CASE WHEN s.rel > 0 THEN 1 / incl_prob ELSE 0 END AS w, s.rel AS rel FROM eruns e LEFT JOIN esmp s ON s.qid = e.qid AND s.doc_id = e.doc_id"
CTES["epr"] = """SELECT j.run, qid, doc_id, rank, coalesce(CAST(rel AS DOUBLE), p, 0) AS p FROM (SELECT *, (rank - 1) // 10 AS band FROM esw) j
        LEFT JOIN (SELECT run, (rank - 1) // 10 AS band, avg(rel) AS p FROM esw WHERE rel IS NOT NULL GROUP BY 1, 2) b ON b.run = j.run AND b.band = j.band"""
for _k in ("cl", "cm", "cc", "mrf", "low"):
    del CTES[_k]


def sql(body: str) -> str:
    """body with the common tables that it needs, in order."""
    order: list[str] = []

    def need(text: str, own: str = "") -> None:
        for name in CTES:
            if name != own and re.search(rf"(?<![\w.']){name}(?![\w(])", text) and name not in order:
                need(CTES[name], name)
                if name not in order:
                    order.append(name)

    need(body)
    head = ",\n".join(f"{n} AS MATERIALIZED ({CTES[n]})" for n in order)
    return f"WITH {head}\n{body}" if order else body
