"""Each operator against brute force on small fixtures, and its odd cases: nulls, empties, ties, repeats, clashing names."""

import hashlib
import itertools
import random
import re
import string
import time

import numpy as np
import pytest
from pyspark import cloudpickle
from pyspark.sql import functions as F

from strandex.llm import htmltext, linededup, mixing, pieces, quality, secrets, shingles, vectors, warc
from strandex.llm.common import components
from strandex.llm.registry import MODEL
from strandex.session import cut as session_cut
from strandex.session import release, scratch_path, scratch_paths, table

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def frame(spark, rows, schema=DOCS):
    if schema == DOCS:
        rows = [(*r, *[None] * (5 - len(r))) for r in rows]
    return spark.createDataFrame(rows, schema)


def words(rng, n, letters="abcdefgh"):
    return [rng.choice(letters) + rng.choice(letters) + rng.choice(letters) for _ in range(n)]


def find(parent, x):
    while parent[x] != x:
        x = parent[x]
    return x


# --- components -----------------------------------------------------------------------------------------


def test_components_of_chains_stars_and_nothing(spark):
    rng = random.Random(3)
    edges = [(i, i + 1) for i in range(30)] + [(100, x) for x in range(101, 130)] + [(rng.randint(200, 240), rng.randint(200, 240)) for _ in range(25)] + [(7, 7), (None, 3)]
    parent = {}
    for a, b in edges:
        if a is None or a == b:
            continue
        for x in (a, b):
            parent.setdefault(x, x)
        a, b = find(parent, a), find(parent, b)
        parent[max(a, b)] = min(a, b)
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert {k: v for k, v in got.items() if k != v} == {k: find(parent, k) for k in parent if find(parent, k) != k}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


# --- 1 quality --------------------------------------------------------------------------------------------


def test_quality_on_held_out_labels(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    got = quality.score_documents(docs, quality.fit_quality(docs, labels)).join(labels, "doc_id").where("held_out").toPandas()
    assert got.score.between(0, 1).all() and (got.predicted == (got.score >= 0.3)).all()
    good, bad = got[got.quality == 1], got[got.quality == 0]
    assert (good.predicted == 1).mean() > 0.97 and (bad.predicted == 0).mean() > 0.8
    # calibrated: mean score near the share of good documents
    assert abs(got.score.mean() - got.quality.mean()) < 0.05


def test_quality_odd_rows(spark):
    docs = frame(spark, [(1, "a b c"), (1, "a b c"), (2, None), (None, "x"), (3, "")])
    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 0), (None, 1, 0), (1, 1, 0)], "doc_id long, quality int, toxic int")
    model = quality.fit_quality(docs, labels)
    got = quality.score_documents(docs, model).collect()
    assert len(got) == 5 and len({r.score for r in got if r.doc_id in (2, 3)}) == 1
    assert quality.score_documents(docs.limit(0), quality.fit_quality(docs.limit(0), labels.limit(0))).count() == 0
    wide = docs.withColumn("score", F.lit("mine")).withColumn("held_out", F.lit(1))
    assert quality.score_documents(wide, model).columns == ["doc_id", "held_out", "score", "predicted"]
    assert quality.keep_good(wide, model).columns == wide.columns


def test_quality_dictionaries_know_whole_documents(spark):
    rng = random.Random(4)
    tail = {q: " ".join(words(rng, 40, letters)) for q, letters in ((0, "vwxyz"), (1, "qrstu"))}
    docs = frame(spark, [(i, " ".join(words(rng, 2500)) + " " + tail[i % 2]) for i in range(60)])  # marks from byte 10,000 on
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(60)], "doc_id long, quality int, toxic int")
    model = quality.fit_quality(docs, labels)
    for q, d in ((0, model.bad), (1, model.good)):
        assert tail[q][40:100].encode() in d and tail[1 - q][40:100].encode() not in d


def test_quality_scores_against_plain_code(spark):
    """Every score from the model's own figures: sizes of all blocks under both dictionaries, the difference, the line."""
    import math

    import zstandard

    rng = random.Random(14)
    docs = frame(spark, [(i, " ".join(words(rng, rng.choice([1, 30, 400, 9000]), "abcd" if i % 2 else "efgh"))) for i in range(80)] + [(90, None), (91, "")])
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(60)], "doc_id long, quality int, toxic int")
    model = quality.fit_quality(docs, labels, blocks_per_row=8)
    assert 0 < len(model.good) and 0 < len(model.bad)
    got = {r.doc_id: r for r in quality.score_documents(docs, model).collect()}
    for r in docs.collect():
        z = [0.0, 0.0]
        if r.text:
            raw, total = r.text.encode(), [0, 0]
            for k, d in enumerate((model.good, model.bad)):
                c = zstandard.ZstdCompressor(level=model.level, dict_data=zstandard.ZstdCompressionDict(d), write_content_size=False, write_dict_id=False)
                total[k] = sum(len(c.compress(raw[i : i + model.block])) for i in range(0, len(raw), model.block))
            x = [(total[1] - total[0]) / sum(total), math.log(min(total) / len(raw))]
            z = [(v - m) / s for v, m, s in zip(x, model.means, model.scales)]
        want = 1 / (1 + math.exp(-(model.weights[0] + model.weights[1] * z[0] + model.weights[2] * z[1])))
        assert got[r.doc_id].score == pytest.approx(want, abs=1e-9) and got[r.doc_id].predicted == (want >= 0.3)
    long = [r.doc_id for r in docs.where("length(text) > 1000 and doc_id >= 60").collect()]
    assert long and all((got[i].score > 0.5) == bool(i % 2) for i in long)


def test_quality_sample_blocks_reach_the_end_of_a_text():
    text = bytes(range(256)) * 100
    blocks = quality._blocks(text, 512, 10)
    assert len(blocks) == 10 and blocks[0] == text[:512] and text.rindex(blocks[-1]) >= 0 and b"".join(quality._blocks(text, 512)) == text
    assert quality._blocks(b"", 512) == [] and [len(b) for b in quality._blocks(b"x" * 513, 512, 64)] == [512, 1]


# --- 2 lines -----------------------------------------------------------------------------------------------


def brute_lines(rows, min_words):
    """rows (doc_id, text), distinct: the kept text of each, by comparing all runs of lines."""
    docs = sorted(rows, key=lambda r: (r[0] is None, r[0] or 0))
    first, gone = {}, set()
    for d, (_, text) in enumerate(docs):
        lines = [(i, x, len(re.findall(r"[^\x20\x09-\x0D]+", x))) for i, x in enumerate((text or "").split("\n"))]
        lines = [x for x in lines if x[2]]
        for i, j in itertools.combinations(range(len(lines) + 1), 2):
            if sum(x[2] for x in lines[i:j]) >= min_words and first.setdefault(tuple(x[1] for x in lines[i:j]), (d, i)) != (d, i):
                gone |= {(d, x[0]) for x in lines[i:j]}
    return {r[0]: "\n".join(x for i, x in enumerate((r[1] or "").split("\n")) if (d, i) not in gone) for d, r in enumerate(docs)}


@pytest.mark.parametrize("seed", range(3))
def test_lines_against_brute_force(spark, seed):
    rng = random.Random(seed)
    pool = [" ".join(words(rng, rng.randint(1, 4))) for _ in range(12)]
    rows = []
    for i in range(25):
        lines = [rng.choice(pool + ["", "  "]) if rng.random() < 0.8 else " ".join(words(rng, 3)) for _ in range(rng.randint(0, 12))]
        rows.append((i, "\n".join(lines)))
    rows += [(30, rows[0][1]), (31, "\n".join([pool[0]] * 9)), (32, None), (33, "")]
    got = {r.doc_id: r.text for r in linededup.drop_repeated_lines(frame(spark, rows), 6).collect()}
    assert got == brute_lines(rows, 6)


def test_line_runs_equal_their_first_copies(spark):
    rng = random.Random(7)
    pool = [" ".join(words(rng, rng.randint(1, 7))) for _ in range(40)]
    rows = []
    for i in range(30):
        lines = [" ".join(words(rng, 3)) for _ in range(rng.randint(0, 4))]
        for _ in range(3):
            at = rng.randrange(30)
            lines += pool[at : at + rng.randint(1, 10)] + [" ".join(words(rng, 4))]
        rows.append((i, "\n".join(lines)))
    text = {d: t.split("\n") for d, t in rows}
    gone = {d: set() for d in text}
    for r in linededup.repeated_runs(frame(spark, rows), 6).collect():
        a, b = text[r.doc_id], text[r.first_doc]
        assert (r.first_doc, r.first_idx) < (r.doc_id, r.idx) and a[r.idx : r.idx + r.n_lines] == b[r.first_idx : r.first_idx + r.n_lines]
        assert sum(len(x.split()) for x in a[r.idx : r.idx + r.n_lines]) >= 6
        gone[r.doc_id] |= set(range(r.idx, r.idx + r.n_lines))
    assert {d: "\n".join(x for i, x in enumerate(lines) if i not in gone[d]) for d, lines in text.items()} == brute_lines(rows, 6)


def test_lines_of_a_long_text(spark):
    rng = random.Random(12)
    run = [" ".join(words(rng, 10)) for _ in range(3000)]
    rows = [(1, "\n".join(run)), (2, "\n".join(["own line", *run[500:2500], "tail"])), (3, "\n".join(run[100:103]))]
    got = {r.doc_id: r.text for r in linededup.drop_repeated_lines(frame(spark, rows)).collect()}
    assert got == {1: rows[0][1], 2: "own line\ntail", 3: rows[2][1]}
    runs = [(r.doc_id, r.idx, r.n_lines, r.first_doc, r.first_idx) for r in linededup.repeated_runs(frame(spark, rows)).collect()]
    assert runs == [(2, 1, 2000, 1, 500)]


def test_lines_odd_rows(spark):
    rng = random.Random(1)
    run = "\n".join(" ".join(words(rng, 20)) for _ in range(4))
    docs = frame(spark, [(5, "own\n" + run), (2, run + "\ntail"), (2, run + "\ntail"), (None, run)])
    wide = docs.withColumn("n_removed", F.lit("clash")).withColumn("_x", F.lit(1))
    got = linededup.drop_repeated_lines(wide)
    assert got.columns == [*docs.columns, "_x", "n_lines", "n_removed"]
    assert sorted((r.doc_id or 0, r.text, r.n_removed) for r in got.collect()) == [(0, "", 4), (2, run + "\ntail", 0), (2, run + "\ntail", 0), (5, "own", 4)]
    assert linededup.drop_repeated_lines(docs.limit(0)).count() == 0
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


# --- 3 top k ------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("block", [7, 4096])
def test_top_k_against_brute_force(spark, block):
    rng = np.random.default_rng(0)
    data = rng.integers(-40, 40, (160, 8))
    data[50:110] = data[50]  # one very common vector: ties go to smaller ids
    rows = [(int(i), [int(x) for x in v]) for i, v in enumerate(data)] + [(None, [1] * 8), (500, None), (501, [5, 5])]
    whole = spark.createDataFrame(rows, "vec_id long, vec array<long>")
    got = {}
    for r in vectors.top_k(whole.where("vec_id % 10 = 0 or vec_id = 501"), whole, 5, pivots=9, block=block, fit_rows=64).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    for q in range(0, 160, 10):
        s = data @ data[q]
        assert got[q] == [(i, s[i]) for i in sorted((i for i in range(160) if i != q), key=lambda i: (-s[i], i))[:5]]
    assert 501 not in got  # its only neighbour would be itself


def test_top_k_large_numbers_few_rows_and_none(spark):
    rows = [(1, [2**30, 3]), (2, [2**30, 2**30 - 1]), (3, [-(2**30), 1])]
    whole = spark.createDataFrame(rows, "vec_id long, vec array<long>")
    got = [tuple(r) for r in vectors.top_k(whole.where("vec_id = 1"), whole, 5).orderBy("rank").collect()]
    assert got == [(1, 1, 2, 2**60 + 3 * (2**30 - 1)), (1, 2, 3, -(2**60) + 3)]
    assert vectors.top_k(whole.limit(0), whole).count() == 0 and vectors.top_k(whole, whole.limit(0)).count() == 0


def test_top_k_of_many_lengths_and_repeated_ids(spark):
    rng = np.random.default_rng(9)
    rows = [(i % 90, [int(x) for x in rng.integers(-50, 50, 1 + i % 6)]) for i in range(240)] + [(7, [3, 4, 5])] * 40
    whole = spark.createDataFrame(rows, "vec_id long, vec array<long>")
    got = sorted((r.query_id, r["rank"], r.score) for r in vectors.top_k(whole.where("vec_id % 9 = 0"), whole, 3, pivots=4, block=16, lengths=2).collect())
    want = []
    for q in sorted({i for i, _ in rows if i % 9 == 0}):
        # an id with several vectors is several queries under one name: its best scores count
        scores = sorted(((sum(x * y for x, y in zip(v, w)), -j) for i, v in rows if i == q for j, w in rows if j != q and len(w) == len(v)), reverse=True)
        want.append((q, scores[0][0]))
    assert [(q, s) for q, r, s in got if r == 1] == want


# --- 9 near vectors --------------------------------------------------------------------------------------------


@pytest.mark.parametrize("tile", [16, 6144])
def test_near_vectors_against_brute_force(spark, tile):
    rng = np.random.default_rng(1)
    base = rng.normal(size=(12, 10))
    v = np.concatenate([base[rng.integers(12, size=70)] + rng.normal(size=(70, 10)) * 0.22, base[[0] * 15], base[[1] * 4] * 3])
    v = v.astype(np.float32)
    rows = [(int(i), [float(x) for x in r]) for i, r in enumerate(v)]
    odd = [(200, None), (201, []), (202, [0.0] * 10), (203, [float("nan")] + [1.0] * 9), (204, [float("inf")] + [1.0] * 9), (205, [None] + [1.0] * 9), (None, [1.0] * 10), (206, [1.0, 2.0])]
    e = spark.createDataFrame(rows + odd, "vec_id long, embedding array<float>").withColumn("node", F.lit("clash")).withColumn("h", F.lit(1))
    got = {r.vec_id: r for r in vectors.near_links(e, 0.95, tile).collect()}
    d = v.astype(np.float64)
    unit = d / np.sqrt((d * d).sum(1))[:, None]
    near = unit @ unit.T >= 0.95
    parent = {i: i for i in range(len(v))}
    for a, b in zip(*np.nonzero(near)):
        a, b = find(parent, int(a)), find(parent, int(b))
        parent[max(a, b)] = min(a, b)
    for i in range(len(v)):
        assert (got[i].n_links, got[i].component_id, got[i].kept) == (near[i].sum() - 1, find(parent, i), find(parent, i) == i)
    for i in (*range(200, 207),):
        assert (got[i].n_links, got[i].component_id, got[i].kept) == (0, i, True)
    assert len(got) == len(rows) + len(odd)


def test_quantisation_bound_holds():
    rng = np.random.default_rng(2)
    u = rng.normal(size=(300, 33)) * rng.exponential(size=(300, 33))
    u /= np.sqrt((u * u).sum(1))[:, None]
    code, scale, err = vectors.quantise(u)
    est = (code.astype(float) @ code.T.astype(float)) * scale[:, None] * scale[None]
    assert (np.abs(u @ u.T - est) <= err[:, None] + err[None] + err[:, None] * err[None]).all()


# --- 4 mixing ---------------------------------------------------------------------------------------------------


def test_mix_targets_and_blocks(spark):
    rng = random.Random(4)
    rows = [(i, " ".join(words(rng, rng.randint(0, 30))), "en", f"s{i % 3}" if i % 7 else None) for i in range(300)] + [(1000 + i, "one two three", "en", "tiny") for i in range(2)]
    docs = frame(spark, rows + [(7, None, "en", "s1"), rows[5], (None, "a b", "en", "s0")])
    mixed = mixing.mix(docs, shards=5)
    got = mixed.collect()
    sizes, targets, taken = {}, {}, {}
    for r in got:
        assert r.size == len((r.text or "").split()) and 0 <= r.taken <= 3 * r.size and r.taken == sum(c.words for c in r.copies)
        sizes[r.source] = sizes.get(r.source, 0) + r.size
        taken[r.source] = taken.get(r.source, 0) + r.taken
        targets[r.source] = r.target
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    want = mixing.targets([sizes[s] for s in order], [(5, 2, 1)[i % 3] for i in range(len(order))])
    assert [targets[s] for s in order] == want and abs(sum(want) - sum(sizes.values())) < 1e-6
    assert all(abs(taken[s] - targets[s]) < 1 and targets[s] <= 3 * sizes[s] + 1e-9 for s in order)
    assert sorted(map(str, got)) == sorted(map(str, mixing.mix(docs.repartition(5), shards=5).collect()))
    drawn = mixing.draw(mixed)
    assert drawn.where(mixing.word_count(F.coalesce("text", F.lit(""))) != F.col("words")).count() == 0
    assert {r.shard for r in drawn.select("shard").distinct().collect()} <= set(range(5))
    assert mixing.mix(docs.limit(0)).count() == 0


def test_splitting_tree_keeps_quotas():
    q = np.array([1000, 37, 0, 400])
    got = mixing.split_quotas(q, 7, 1)
    assert (got.sum(0) == q).all() and np.ptp(got.sum(1)) <= 7 and (got >= 0).all()
    assert (got == mixing.split_quotas(q, 7, 1)).all() and (got != mixing.split_quotas(q, 7, 2)).any()


# --- 5 warc ---------------------------------------------------------------------------------------------------------


def test_warc_round_trip(spark):
    big = "<p>" + "é" * 60 + "\r\n\r\nWARC/1.1\r\nContent-Length: 3\r\n\r\n"
    rows = [(3, "http://a.example/x?y#z", big), (1, "http://b.example/\r\nX: 1", big), (1, "http://b.example/\r\nX: 1", big), (2, None, big), (9, "u", "short"), (8, "u", "short"), (7, "", None), (None, "n", big)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit("clash"))
    path = scratch_path(spark, "warctest")
    warc.write_warc(pages, path, records_per_file=4)
    records = warc.read_warc(spark, path)
    assert records.count() == 24
    whole = warc.assemble(records)
    assert whole.count() == 8 and whole.where("request is null or response is null or metadata is null").count() == 0
    assert records.where("record_type = 'response' and stated_digest <> concat('sha256:', digest)").count() == 0
    assert {r.payload for r in records.where("record_type = 'response'").collect()} == {big, "short", ""}
    want = sorted(((p, len((h or "").encode()), hashlib.sha256((h or "").encode()).hexdigest(), *(("revisit", 1) if h == big and p != 1 else ("response", None))) for p, _, h in rows), key=repr)
    assert sorted(map(tuple, warc.page_rows(whole).collect()), key=repr) == want
    empty = scratch_path(spark, "warcempty")
    warc.write_warc(pages.limit(0), empty)
    assert warc.read_warc(spark, empty).count() == 0


def test_warc_revisits_are_found_by_digest(spark):
    big = "<p>" + "b" * 200_000
    pages = spark.createDataFrame([(i, f"http://h.example/{i}", big) for i in range(1, 40)] + [(50 + i, None, "") for i in range(30)], "page_id long, url string, html string")
    path = scratch_path(spark, "warcrevisit")
    warc.write_warc(pages, path, bytes_per_file=1_000_000)
    records = warc.read_warc(spark, path)
    assert records.groupBy("file").count().agg(F.max("count")).first()[0] <= 15  # files bounded in bytes
    assert records.where("record_type = 'response' and not intact").count() == 0
    whole = warc.assemble(records)
    # what the revisits state about their page doesn't matter where the archive holds the response
    lied = whole.withColumn("response", F.col("response").withField("refers_to", F.lit(77).cast("long")).withField("stated_bytes", F.lit(1).cast("long")))
    got = {r.page_id: r for r in warc.page_rows(lied).collect()}
    assert all((got[i].record_type, got[i].refers_to, got[i].payload_bytes) == ("revisit", 1, len(big)) for i in range(2, 40)) and got[1].record_type == "response"
    assert len(got) == 69 and all(got[50 + i].record_type == "response" for i in range(30))


# --- 6 html ------------------------------------------------------------------------------------------------------------


PAGE = """<!doctype html><html><head><title>T</title><style>p{}</style></head><body class="has-sidebar"><header><h1>Site</h1></header>
<div id="main-menu"><ul><li><a href=/a>A</a><li><a href=/b>B</a></ul></div><div class="cookie-notice">We use cookies</div>
%s<aside><p>beside</p></aside><form><p>write</p></form><div id="comments"><p>%s</p></div><footer>&copy; x</footer><script>if (a<b) "</p>"</script></body></html>"""
BODY = "<h2>The  title</h2><p>First &amp; <b>bol</b>d text, long enough to be one.<br>Next line<p>Second paragraph with <a href=x>a link</a> in it.<ul><li>item one<li>item two</ul><table><tr><td>c1<td>c2</table>"
TEXT = "The title First & bold text, long enough to be one. Next line Second paragraph with a link in it. item one item two c1 c2"


@pytest.mark.parametrize("wrap", ["<article>%s</article>", "<main>%s</main>", '<div class="content">%s</div>', "<article><section>%s</section></article>"])
def test_main_text_of_templates(wrap):
    assert htmltext.main_text(PAGE % (wrap % BODY, "a comment, long and longer " * 20)) == TEXT


def test_main_text_of_an_article_in_two_elements():
    first, second = "<p>" + "one long paragraph of it, " * 9 + "</p>", "<p>" + "and another one further down, " * 9 + "</p>"
    page = PAGE % (f"<article>{first * 3}</article><div><a href=x>in between</a></div><article>{second}</article>", "x")
    assert htmltext.main_text(page) == " ".join(re.sub("<[^>]*>", " ", first * 3 + second).split())


def test_pages_of_the_tables(spark, tiny):
    import html

    for r in htmltext.extract_pages(table(spark, tiny, "pages")).join(table(spark, tiny, "pages").select("page_id", "html"), "page_id").collect():
        inner = re.search(r"<article>(.*?)</article>", r.html, re.S)[1]
        want = " ".join(html.unescape(re.sub(r"<[^>]*>", "", re.sub(r"</?(?:p|h1|br)>", " ", inner))).split())
        assert r.text == want and r.n_chars == len(want)


def test_densities_against_brute_force():
    """Every element's density and sum from its definition, on random trees without names or roles."""
    rng = random.Random(6)

    def build(depth):
        tag = rng.choice(["div", "section", "blockquote"])
        if depth == 0 or rng.random() < 0.3:
            return f"<{tag}>{' '.join(words(rng, rng.randint(0, 20)))}{'<a href=x>' + ' '.join(words(rng, rng.randint(1, 5))) + '</a>' if rng.random() < 0.5 else ''}</{tag}>"
        return f"<{tag}>{''.join(build(depth - 1) for _ in range(rng.randint(1, 4)))}</{tag}>"

    def counts(n):
        below = [counts(k) for k in n.kids]
        c = sum(len(re.sub(r"\s", "", p)) for p in n.parts if isinstance(p, str)) + sum(b[0] for b in below)
        lc, lt = sum(b[2] for b in below), sum(b[3] for b in below)
        return (c, sum(b[1] + 1 for b in below), c if n.tag == "a" else lc, lt + (n.tag == "a"))

    for _ in range(30):
        root = htmltext.parse("".join(build(4) for _ in range(3)))
        order = htmltext._measure(root)
        htmltext._densities(root, order)
        body_c, _, body_lc, _ = counts(root)
        for n in order:
            c, t, lc, lt = counts(n)
            want = 0.0
            if c:
                base = np.log(c / max(1, c - lc) * lc + body_lc / body_c * c + np.e)
                want = c / max(1, t) * np.log(c / max(1, lc) * max(1, t) / max(1, lt)) / np.log(max(1.2, base))
            assert n.density == pytest.approx(want) and (n.chars, n.tags, n.lchars, n.ltags) == (c, t, lc, lt)
            blocks = [k for k in n.kids if k.tag != "a"]
            assert n.total == pytest.approx(sum(k.density for k in blocks) if blocks else want)


def test_main_text_by_density_alone():
    """No article element, role or name: sums of densities find the text, links and short notes stay out."""
    text = [" ".join(words(random.Random(i), 60)) for i in range(5)]
    links = "".join(f"<li><a href=/{i}>link {i} here</a></li>" for i in range(30))
    page = f"<body><div><ul>{links}</ul></div><div><div><h2>Its title</h2>{''.join(f'<p>{t}</p>' for t in text)}</div></div><div><span>note</span> <a href=x>more</a></div></body>"
    assert htmltext.main_text(page) == " ".join(["Its title", *text])


def test_main_text_names_lower_weights_only():
    story = " ".join(words(random.Random(2), 50))
    assert htmltext.main_text(f"<body><div class='side story'><p>{story}</p></div></body>") == story
    assert htmltext.main_text(f"<body><div class='sidebar'><p>{story}</p></div></body>") == story
    # what speaks against a block counts more than its length, up to a point
    aside = " ".join(words(random.Random(3), 100))
    assert htmltext.main_text(f"<body><div class='sidebar'><p>{aside}</p></div><div><p>{story}</p></div></body>") == story
    # a short article that has long comments on it
    assert htmltext.main_text(f"<body><article><h1>A title</h1><p>Short one.</p><div class=comments>{'<p>' + aside + '</p>'}</div></article>") == "A title Short one."
    assert htmltext.main_text(f"<body><nav><p>{story}</p></nav></body>") == ""
    assert htmltext.main_text(f"<body><form><div><p>{story}</p></div></form></body>") == story


def test_main_text_of_hostile_pages_is_linear():
    import time

    n = 20_000
    pages = [
        "<a" * 5 * n, "<div>" * n + "</p>" * n, "<li><ul>" + "<div>" * n + "<li></li>" * n, "<b><div>" + "<i>" * n + "</b>" * n, "<b x='x>y' " * n + '"', "<script>" + "</script " * n,
        "<!--" * n, "<ul>" * n + "</div>" * n, "<a " + 'class="' * n + ">x", "<a " + "= " * n + ">x", "<article>" * n + "x", "<p>" * n + "x", "<table><tr><td>" * n + "</p>" * n,
    ]
    for page in pages:
        t = time.perf_counter()
        htmltext.main_text(page)
        assert time.perf_counter() - t < 3, page[:20]


def test_main_text_odd_pages(spark):
    deep = "<div>" * 5000 + "deep text" + "</div>" * 5000
    rows = [(1, "u", None), (2, None, ""), (3, "u", "plain"), (None, "u", deep), (5, "u", "<p>cut <b"), (5, "u", "<p>cut <b"), (6, "u", "<script>x"), (7, "u", "<p a='unclosed>text")]
    got = sorted((r.page_id or 0, r.text) for r in htmltext.extract_pages(spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit(0))).collect())
    assert [x for x in got if x[0] != 7] == [(0, "deep text"), (1, ""), (2, ""), (3, "plain"), (5, "cut"), (5, "cut"), (6, "")]


# --- 7 sentencepiece --------------------------------------------------------------------------------------------------------


def test_pieces_equal_the_library(spark, tiny):
    e = pieces.Encoder(MODEL)
    texts = [r.text for r in table(spark, tiny, "documents").select("text").collect()]
    rng = random.Random(5)
    parts = ["a", "b", " ", "  ", "   ", "the", "ing", "\n", "\t", "é", "一", "\U0001f600", "0", "<s>", "▁", "…", "ß", " ", "ﬁ", "x́", ".", ",", "'s"]
    texts += ["".join(rng.choice(parts) for _ in range(rng.randint(0, 40))) for _ in range(1500)] + ["", " ", " " * 500 + "x" * 3000 + " " * 33]
    for t in texts:
        ids = e.encode(t)
        assert ids == e.v.sp.encode(t)
        if "▁" not in t:
            assert e.decode(ids) == t


def test_stream_commits_early_and_window_is_bounded():
    v = pieces.Vocabulary(MODEL)
    s = pieces.StreamingViterbi(v)
    text = v.prepare("".join(random.Random(6).choice(string.ascii_lowercase + " .") for _ in range(4000)))
    out, widest = [], 0
    for i in range(0, len(text), 7):
        out += s.feed(text[i : i + 7])
        widest = max(widest, len(s.text))
    early = len(out)
    out += s.finish()
    assert out == v.sp.encode(text[1:].replace("▁", " ")) and early > 0.9 * len(out) and widest < 12 * v.longest


def test_encode_column_odd_rows(spark):
    docs = frame(spark, [(1, "hello  world"), (1, "hello  world"), (None, None), (3, ""), (4, "▁")]).withColumn("ids", F.lit("clash"))
    got = pieces.encode_column(docs, MODEL)
    assert sorted((r.doc_id or 0, r.n_ids, r.round_trip) for r in got.collect()) == [(0, 0, True), (1, 4, True), (1, 4, True), (3, 0, True), (4, got.where("doc_id = 4").first().n_ids, False)]
    assert {r.text for r in pieces.decode_column(got, MODEL).where("doc_id in (1, 3)").collect()} == {"hello  world", ""}
    assert pieces.encode_column(docs.limit(0), MODEL).count() == 0


# --- 8 secrets -----------------------------------------------------------------------------------------------------------------


def brute_spans(t):
    rules = [("assign", r"(?i:(password|passwd|secret|token|api_?key))[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 2, 12), ("access", r"AKIA[A-Z0-9]+", 0, 18), ("hex", r"[0-9a-f]+", 0, 16)]
    out = []
    for i, (k, p, g, n) in enumerate(rules):
        out += [(m.start(), i, f"{k}:{m.start()}:{m.end()}") for m in re.finditer(p, t) if len(m[g]) >= n]
    return [x[2] for x in sorted(out)]


def test_secrets_against_brute_force(spark):
    rng = random.Random(7)
    parts = ["password", "Token", "API_KEY", "apikey", "secret", "=", ":", " ", '"', "'", "deadbeef01234567", "AKIA", "ABCDEFGH1234567", "é", "\U0001f600", "x", "\n", "==", "0123456789abcdef0"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randint(0, 25))) for _ in range(300)] + [None, "", "password=token= abcdefghijklmnop", "token: abc secret=abcdefghijkl"]
    docs = frame(spark, list(enumerate(texts)) + [(5, texts[5]), (None, texts[6])]).withColumn("spans", F.lit("clash"))
    ledger = secrets.scan_unseen(docs)
    got = secrets.digest(secrets.locate(docs, ledger)).collect()
    assert len(got) == len(texts) + 2
    for r in got:
        if r.doc_id is not None:
            want = brute_spans(texts[r.doc_id] or "")
            assert r.spans == ",".join(want) and r.base_sha256 == hashlib.sha256(r.spans.encode()).hexdigest()
            assert [r.n_assign, r.n_access, r.n_hex] == [sum(x.startswith(k) for x in want) for k in ("assign", "access", "hex")]
    assert not re.search("Python|Pandas|Arrow", secrets.locate(docs, ledger)._jdf.queryExecution().executedPlan().toString())


def test_secrets_of_a_text_with_very_many(spark):
    one = "token=abcdefghijkl "
    docs = frame(spark, [(1, one * 30_000), (2, "é " + one), (3, "x" * 300_000), (4, None)])
    got = {r.doc_id: r for r in secrets.digest(secrets.locate(docs, secrets.extend_ledger(docs))).collect()}
    want = ",".join(f"assign:{i * len(one)}:{i * len(one) + len(one) - 1}" for i in range(30_000))
    assert (got[1].n_assign, got[1].spans, got[2].spans) == (30_000, want, f"assign:2:{len(one) + 1}")
    assert got[1].base_sha256 == hashlib.sha256(want.encode()).hexdigest() and got[3].spans == got[4].spans == ""


def test_ledger_scans_only_what_is_new(spark):
    old, new = frame(spark, [(1, "token=abcdefghijklmnop"), (2, "x")]), frame(spark, [(3, "x"), (4, "secret: abcdefghijklmnop")])
    ledger = secrets.scan_unseen(old)
    assert secrets.scan_unseen(new, ledger).count() == 1 and secrets.scan_unseen(new, ledger, "next-rules").count() == 2
    both = secrets.extend_ledger(new, ledger)
    assert both.count() == 3 and secrets.locate(new, both).where("size(spans) > 0").count() == 1
    assert secrets.scan_unseen(old.limit(0)).count() == 0


# --- 10 shingles ----------------------------------------------------------------------------------------------------------------


def brute_near(rows, percent=80):
    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    parent = {i: i for i in sets}
    for a, b in itertools.combinations(sets, 2):
        x, y = sets[a], sets[b]
        if x and y and 100 * len(x & y) >= percent * len(x | y):
            a, b = find(parent, a), find(parent, b)
            parent[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), find(parent, i)) for i in sets}


@pytest.mark.parametrize("block", [4, 2000])
def test_shingles_against_brute_force(spark, monkeypatch, block):
    monkeypatch.setattr(shingles, "BLOCK", block)
    rng = random.Random(8)
    base = [words(rng, 60) for _ in range(6)]
    passage = words(rng, 40)
    rows = []
    for i in range(90):
        w = list(base[i % 6])
        for _ in range(rng.randint(0, 4)):
            w[rng.randrange(60)] = rng.choice(["New", "old", "ÄÖ"])
        if i % 4 == 0:
            w = words(rng, 30) + passage
        rows.append((i, "  ".join(w)))
    rows += [(200, "A b c"), (201, "a B\tc"), (202, "a b c d"), (203, None), (204, ""), (205, " \n"), (206, rows[3][1].upper())]
    docs = frame(spark, rows + [rows[10]]).withColumn("node", F.lit("clash")).withColumn("sig", F.lit(1))
    got = shingles.near_documents(docs).collect()
    want = brute_near(rows)
    assert len(got) == len(rows) + 1
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == want
    kept = shingles.one_of_each(docs)
    assert kept.columns == docs.columns and sorted(r.doc_id for r in kept.collect()) == sorted(i for i, (_, c) in want.items() if i == c)


def test_shingles_of_groups_joined_after_their_best_pair_fails(spark, monkeypatch):
    monkeypatch.setattr(shingles, "BLOCK", 4)
    for name, value in (("GROUPS", 1), ("SHORT", 0), ("LONG", 1)):
        monkeypatch.setattr(shingles, name, value)  # bounds know sizes only: the pair that looks most alike often doesn't link
    rows = []
    for family in range(12):
        rng = random.Random(family)
        for _ in range(24):
            w = [f"w{family}x{k}" for k in range(100)]
            for _ in range(rng.randint(1, 4)):
                w[rng.randrange(100)] = f"v{rng.randrange(10**9)}"
            rows.append((len(rows) * 7919 % 9973, " ".join(w[rng.randint(0, 6) : 100 - rng.randint(0, 6)])))
    cloudpickle.register_pickle_by_value(shingles)  # so that workers see GROUPS too
    try:
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in shingles.near_documents(frame(spark, rows)).collect()}
    finally:
        cloudpickle.unregister_pickle_by_value(shingles)
    assert got == brute_near(rows)


def test_shingles_null_ids_and_nothing(spark):
    t = " ".join(words(random.Random(9), 20))
    docs = frame(spark, [(None, t), (4, t), (9, t)])
    assert sorted((r.doc_id or 0, r.component_id) for r in shingles.near_documents(docs).collect()) == [(0, None), (4, 4), (9, 4)]
    assert shingles.near_documents(docs.limit(0)).count() == 0
    assert shingles.one_of_each(docs).count() == 2


def test_tree_finds_all_that_the_bound_allows():
    rng = np.random.default_rng(3)
    points = rng.poisson(1.2, (400, 16)).astype(np.uint16)
    points[100:200] = points[100] + (rng.random((100, 16)) < 0.05)
    sizes = points.sum(1).astype(np.int64)
    tree = shingles.CountTree(points, sizes, 80)
    got = sorted(tuple(sorted(p)) for i, j, _ in tree.pairs() for p in zip(i.tolist(), j.tolist()))
    bound = np.minimum(points[:, None], points[None]).sum(2)
    want = [(i, j) for i in range(400) for j in range(i + 1, 400) if 180 * bound[i, j] >= 80 * (sizes[i] + sizes[j])]
    assert got == want and len(want) > 4000


@pytest.mark.parametrize("short", [0, 30, 4096])
def test_points_bound_overlaps(monkeypatch, short):
    monkeypatch.setattr(shingles, "SHORT", short)
    rng = random.Random(5)
    base = words(rng, 70)
    texts = [" ".join(w if rng.random() < 0.9 else "x" + w for w in base[: rng.randint(0, 70)]) for _ in range(30)]
    sets = shingles.shingle_sets(texts)
    sizes = np.array([len(s) for s in sets])
    points = shingles.Points([shingles.point_of(s) for s in sets], sizes)
    assert (points.counts.sum(1) == sizes).all()
    for i, j in itertools.combinations(range(30), 2):
        both = len(np.intersect1d(sets[i], sets[j]))
        fine, coarse = points.overlap(i, j), int(np.minimum(points.counts[i], points.counts[j]).sum())
        assert both <= fine <= coarse


def test_shingles_of_a_signature_in_units(spark, monkeypatch):
    """A signature shared by many unlike texts, in more members than a unit takes."""
    monkeypatch.setattr(shingles, "BLOCK", 6)
    monkeypatch.setattr(shingles, "_heavy_shingles", lambda *_: np.zeros(0, np.uint64))
    rng = random.Random(11)
    phrases = [" ".join(words(rng, 5)) for _ in range(300)]
    common = min(phrases, key=lambda x: shingles.shingle_sets([x])[0][0])  # early in the order
    rows = []
    for family in range(20):
        base = words(rng, 25)
        for i in range(3 if family else 12):
            rows.append((len(rows) * 31 % 1009, " ".join([common, *base[:-1], "z" * (i + 1)])))
    asked = []
    monkeypatch.setattr(shingles, "cut", lambda df, name: (asked.append(name), session_cut(df, name))[1])
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in shingles.near_documents(frame(spark, rows)).collect()}
    assert got == brute_near(rows) and "hot" in asked


def test_shingles_drop_what_is_spent(spark, monkeypatch):
    """Signatures aren't kept beside the texts, and a finished step's shuffle files go before the next step."""
    beside, released = {}, []
    monkeypatch.setattr(shingles, "cut", lambda df, name: (beside.setdefault(name, (" ".join(scratch_paths(spark)), len(released))), session_cut(df, name))[1])
    monkeypatch.setattr(shingles, "release", lambda s: (released.append(s), release(s)))
    t = [words(random.Random(k), 40) for k in range(5)]
    rows = [(10 * k + i, " ".join([*w[: 40 - i]])) for k, w in enumerate(t) for i in range(3)]
    already = " ".join(scratch_paths(spark)).count("strandex-sets-")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in shingles.near_documents(frame(spark, rows)).collect()}
    assert got == brute_near(rows)
    assert beside["texts"][0].count("strandex-sets-") == already
    assert beside["shared"][1] < beside["texts"][1] < beside["units"][1] < beside["maybe"][1]


def test_release_of_shuffle_files(spark):
    def files():
        return {x for x in spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllBlocks().mkString(" ").split() if x.startswith("shuffle_")}

    before = files()
    session_cut(spark.range(1000).repartition(7, "id"), "moved")
    ours = files() - before
    assert ours
    until = time.time() + 20
    while ours & files() and time.time() < until:
        session_cut(spark.range(9), "next")  # Spark may hold the last step itself
        release(spark)
        time.sleep(0.1)
    assert not ours & files()


def test_shingles_of_very_long_texts(spark):
    """Past the size up to which points are lists, and past 65,536 shingles."""
    rng = random.Random(3)
    w = [f"w{rng.randrange(10**6)}" for _ in range(70_000)]
    near, far = list(w), list(w)
    for _ in range(1000):
        near[rng.randrange(len(w))] = "x"
    for _ in range(6000):
        far[rng.randrange(len(w))] = "y"
    rows = [(5, " ".join(w)), (3, " ".join(near)), (9, " ".join(far)), (1, "short one of its own"), (8, " ".join(w[:3000])), (7, " ".join(w[:2900]))]
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in shingles.near_documents(frame(spark, rows)).collect()} == brute_near(rows)


# --- pipeline --------------------------------------------------------------------------------------------------------------------


def test_mix_stage_goes_by_shard_and_place(spark, tiny):
    import corpus_pipeline as p

    docs = table(spark, tiny, "documents")
    want = mixing.draw(mixing.mix(docs)).toPandas().sort_values(["shard", "place"])
    assert want.shard.nunique() > 1
    assert [(r.doc_id, r.text) for r in p.mix_stage(spark, docs, tiny).collect()] == list(zip(want.doc_id, want.text))


@pytest.mark.parametrize("rows", [[], [(None, None, None, None, None)], [(1, "", "en", None, 0), (1, "", "en", None, 0), (None, "one two", None, "s", 7), (2, "a " * 30_000, "en", "s", None), (3, None, None, "t", None)]])
def test_stages_on_odd_tables(spark, tiny, rows):
    """Each stage by itself: nothing, nulls everywhere, repeats, a very long text, columns named as the operators' own."""
    import corpus_pipeline as p

    docs = spark.createDataFrame(rows, DOCS)
    for clash in ("_key", "_c", "copies", "node", "f", "n_lines", "size", "a.b", "_text", "ids", "score", "__0", "shard"):
        docs = docs.withColumn(clash, F.lit("mine"))
    for name, stage in p.STAGES[:-1]:
        out = stage(spark, docs, tiny)
        assert out.columns == docs.columns, name
        assert out.count() <= 3 * len(rows)
    ids = p.STAGES[-1][1](spark, docs, tiny)
    assert ids.count() == len(rows) and ids.where("round_trip").count() == len(rows)


def test_pipeline_stages(spark, tiny):
    import corpus_pipeline as p

    docs = table(spark, tiny, "documents")
    columns = docs.columns
    model = quality.fit_quality(docs, table(spark, tiny, "labels"))
    for i, (_, stage) in enumerate(p.STAGES):
        before = docs
        rows = {r.doc_id: r.text for r in before.collect()}
        docs = spark.createDataFrame(stage(spark, before, tiny).toPandas()) if i < 4 else stage(spark, before, tiny)
        if i < 4:
            assert docs.columns == columns
        if i == 0:
            want = {r.doc_id for r in quality.score_documents(before, model).where("predicted = 1").collect()}
            assert {r.doc_id for r in docs.collect()} == want
        if i == 1:
            want = {k: t for k, t in brute_lines(list(rows.items()), 50).items() if t == rows[k] or t.split()}
            assert {r.doc_id: r.text for r in docs.collect()} == want
        if i == 2:
            want = {k for k, (_, c) in brute_near(list(rows.items())).items() if k == c}
            assert {r.doc_id for r in docs.collect()} == want
        if i == 3:
            assert {r.doc_id for r in docs.collect()} <= set(rows)
            n = sum(len(r.text.split()) for r in docs.collect())
            assert abs(n - sum(len(t.split()) for t in rows.values())) <= 20
        if i == 4:
            lib = pieces.Vocabulary(MODEL).sp
            texts = sorted(r.text for r in before.collect())
            assert sorted(map(list, (r.ids for r in docs.collect()))) == sorted(lib.encode(texts))
    out = p.run(spark, tiny)
    assert {"doc_id", "n_ids", "ids"} <= set(out.columns) and out.count() == docs.count()
