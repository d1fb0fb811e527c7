"""Quality of the pipeline operators on the given tables and on planted cases, and their behaviour on odd input."""

import base64
import hashlib
import random
import re
from collections import Counter
from html.parser import HTMLParser

import duckdb
import numpy as np
import pytest

_tokenizer_assets = pytest.importorskip("tempagg._tokenizer_assets")
from pyspark.sql import functions as F  # noqa: E402

from tempagg.llm import ann, bpe, html_text, line_dedup, mixing, ngram_join, queries, secrets, suffix_dedup, topk, toxicity  # noqa: E402

RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
PATTERN = _tokenizer_assets.PATTERN
rnd = random.Random(23)
SMALL = "/root/testdata/sf0.01"


def table(spark, name, sf=SMALL):
    return spark.read.parquet(f"{sf}/{name}.parquet")


def words(n, alphabet="abcdefgh"):
    return " ".join("".join(rnd.choice(alphabet) for _ in range(rnd.randint(2, 6))) for _ in range(n))


# --- toxicity ---------------------------------------------------------------------------------------------------------
def test_label_model_learns_accuracies_from_votes_alone():
    g = np.random.default_rng(1)
    truth = g.random(4000) < 0.2
    model = toxicity.LabelModel({f"v{i}": i for i in range(6)}, 0.2)
    hit, false = [0.8, 0.7, 0.6, 0.6, 0.5, 0.5], [0.01, 0.02, 0.05, 0.05, 0.3, 0.3]
    x = np.zeros((4000, model.size), np.float32)
    for j in range(6):
        x[:, j] = np.where(truth, g.random(4000) < hit[j], g.random(4000) < false[j])
    x[:, 3] = x[:, 2]  # two voters that always agree
    for s in range(6):
        x[:, 6 + s] = 1 - x[:, s : 6 : toxicity.SLICES].max(axis=1)
    q = model.fit(x).posterior(x)
    right = model.accuracies()
    known = [0, 1, 2, 4, 5]  # what the true rates would give, the doubled voter once
    z = np.log(0.2 / 0.8) + sum(np.where(x[:, j] > 0, np.log(hit[j] / false[j]), np.log((1 - hit[j]) / (1 - false[j]))) for j in known)
    best = ((z > 0) == truth).mean()
    assert right[0] > 0.85 > 0.5 > right[4] and ((q > 0.5) == truth).mean() > best - 0.05
    assert model.correlation[2, 3] > 0.9 and model.weight[2] < 0.7 < model.weight[0]


def test_classifier_learns_beyond_wrong_and_missing_labels(spark):
    def text(toxic, i):
        own = rnd.sample(["vile", "foul", "nasty", "grim", "rank"], 3) if toxic else rnd.sample(["calm", "kind", "fair", "mild"], 2)
        unseen = ["blight"] if toxic and i >= 600 else []  # a word that no labelled document holds
        return " ".join([*own, *unseen, words(12)])

    truth = {i: i % 4 == 0 for i in range(1500)}
    docs = spark.createDataFrame([(i, text(t, i)) for i, t in truth.items()], "doc_id long, text string")
    noisy = [(i, int(t != (rnd.random() < 0.08))) for i, t in truth.items() if i < 600]
    labels = spark.createDataFrame(noisy, "doc_id long, toxic int")
    model = toxicity.fit(docs, labels)
    assert model.weights["blight"] > 0.5 and "vile" in model.weights
    got = {r.doc_id: r.predicted for r in toxicity.toxicity(docs, labels, model=model).collect()}
    assert sum(got[i] == t for i, t in truth.items()) >= 0.99 * len(truth)
    assert sum(got[i] != y for i, y in noisy) > 20  # it does not follow the labels where they are wrong


# --- mixing -----------------------------------------------------------------------------------------------------------
@pytest.mark.parametrize("factors", [None, {"q1t0": 1.0, "q0t0": 0.2, "q1t1": 0.05, "q0t1": 0.05}, {"q1t0": 2.0, "q0t0": 1.0}])
def test_mixing_meets_every_target(spark, factors):
    out = mixing.mix(table(spark, "documents"), table(spark, "labels"), factors=factors)
    names = [c[2:] for c in out.columns if c.startswith("p_")]
    rows = out.select("rate", "n_tokens", "gap", *[f"p_{d}" for d in names]).collect()
    assert len(rows) == table(spark, "documents").count() and all(r.rate >= 0 for r in rows)
    for d in names:
        wanted = (mixing.FACTORS if factors is None else factors).get(d, 1.0)
        base, now = (sum(w * r.n_tokens * r[f"p_{d}"] for r, w in ((r, x(r)) for r in rows)) for x in (lambda r: 1.0, lambda r: r.rate))
        assert abs(now / base - wanted) <= 0.01 * wanted + 1e-9
    assert rows[0].gap <= mixing.TOLERANCE


def test_mixing_says_what_cannot_be_met(spark):
    post = spark.createDataFrame([(1, 10, 0.5, 0.5), (2, 20, 0.5, 0.5)], "doc_id long, n_tokens long, p_a double, p_b double")
    got = mixing.fit_rates(post, {"a": 30.0, "b": 3.0}).collect()
    assert all(r.rate >= 0 and r.gap > 0.1 for r in got)


# --- line dedup -------------------------------------------------------------------------------------------------------
@pytest.mark.parametrize("broadcast", [line_dedup.BROADCAST, 0])
def test_line_dedup_near_the_threshold(spark, monkeypatch, broadcast):
    monkeypatch.setattr(line_dedup, "BROADCAST", broadcast)
    rows, spread = [], {f"line {k} {c}": k for k in (1, 2, 6, 7, 8, 9, 10, 40) for c in "xyz"}
    for i in range(120):
        lines = [t for t, k in spread.items() if i % 60 < k]
        rnd.shuffle(lines)
        rows.append((i, "\n".join([f"own {i}", *lines, *lines[:1]]), f"s{i % 60}"))
    got = {r.doc_id: r for r in line_dedup.line_dedup(spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(7)).collect()}
    first = {}
    for i, t, _ in rows:
        for at, x in enumerate(t.split("\n")):
            first.setdefault(x, (i, at))
    for i, t, _ in rows:
        keep = [x for at, x in enumerate(t.split("\n")) if spread.get(x, 0) < 8 or first[x] == (i, at)]
        assert got[i].text == "\n".join(keep) and got[i].n_removed == t.count("\n") + 1 - len(keep)


# --- secrets ----------------------------------------------------------------------------------------------------------
def spans_of(text):
    """The base spans, from the contract's words alone."""
    out = []
    for m in re.finditer(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text, re.I | re.A):
        if len(m.group(2)) >= 6:
            out.append((m.start(), 0, f"assign:{m.start()}:{m.end()}"))
    out += [(m.start(), 1, f"access:{m.start()}:{m.end()}") for m in re.finditer(r"AKIA[A-Z0-9]+", text) if len(m.group()) >= 20]
    out += [(m.start(), 2, f"hex:{m.start()}:{m.end()}") for m in re.finditer(r"[0-9a-f]+", text) if len(m.group()) >= 24]
    return [x[2] for x in sorted(out)]


def test_secrets_on_the_documents(spark):
    texts = {r.doc_id: r.text or "" for r in table(spark, "documents").collect()}
    found = 0
    for r in queries.op5_secret_scans(spark, SMALL).collect():
        base = spans_of(texts[r.doc_id])
        found += len(base)
        assert r.base_sha256 == hashlib.sha256(",".join(base).encode()).hexdigest()
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(x.startswith(k) for x in base) for k in ("assign", "access", "hex"))
        assert [x for x in r.spans.split(",") if x and not x.startswith("random")] == base
    assert found > 0


def test_secrets_tell_digests_from_keys():
    scan = secrets.Scanner(secrets.load_ranks(RANKS), PATTERN)
    seen = lambda s: bool(scan.random(f"see {s} there", []))
    for name in ("md5", "sha1", "sha224", "sha256", "sha512"):
        digests = [hashlib.new(name, str(i).encode()).digest() for i in range(30)]
        assert not any(seen(base64.b64encode(d).decode()) for d in digests), name
        assert not any(seen(f"{name}-{base64.b64encode(d).decode()}") for d in digests), name
        if name in ("md5", "sha256"):
            assert not any(seen(base64.b32encode(d).decode()) for d in digests), name
    g = random.Random(4)
    base62 = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    assert sum(seen("".join(g.choices(base62, k=16))) for _ in range(200)) >= 180
    assert sum(seen("".join(g.choices(base62 + "+/", k=40))) for _ in range(200)) >= 198


# --- pages ------------------------------------------------------------------------------------------------------------
class Plain(HTMLParser):
    """Words of a page outside of elements that are never shown: an independent reading, without layout."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.shut, self.words = 0, []

    def handle_starttag(self, tag, attrs):
        if tag in ("head", "script", "style", "title"):
            self.shut += 1

    def handle_endtag(self, tag):
        if tag in ("head", "script", "style", "title"):
            self.shut -= 1

    def handle_data(self, data):
        if not self.shut:
            self.words += data.split()


def test_extraction_shows_every_visible_word_of_the_pages(spark):
    pages = {r.page_id: r.html for r in table(spark, "pages").collect()}
    got = html_text.extract_text(table(spark, "pages")).collect()
    assert len(got) == len(pages)
    for r in got:
        p = Plain()
        p.feed(pages[r.page_id] or "")
        shown = [w for w in r.text.split() if w != "-" and not re.fullmatch(r"\d+\.", w)]
        assert Counter("".join(shown)) == Counter("".join(w for w in p.words if w != "-" and not re.fullmatch(r"\d+\.", w)))
        assert r.n_chars == len(r.text)


def made_page(depth=0):
    """(html, words that show in order) of a random well-formed piece."""
    kind = rnd.choice(["text", "p", "div", "ul", "b", "hide", "blank", "table"] if depth < 4 else ["text"])
    if kind == "text":
        w = words(rnd.randint(1, 3))
        return w + " ", w.split()
    inner = [made_page(depth + 1) for _ in range(rnd.randint(1, 3))]
    html, shown = "".join(h for h, _ in inner), [w for _, s in inner for w in s]
    if kind == "hide":
        return f"<div style='display:none'>{html}</div>", []
    if kind == "blank":
        w = words(1)
        return f"<div style='visibility:hidden'>{words(2)}<span style='visibility:visible'>{w}</span></div>", [w]
    if kind == "ul":
        return "<ul>" + "".join(f"<li>{h}</li>" for h, _ in inner) + "</ul>", shown
    if kind == "table":
        w = [words(1) for _ in range(4)]
        return f"<table><tr><td>{w[0]}</td><td>{w[1]}</td></tr><tr><td>{w[2]}</td><td>{w[3]}</td></tr></table>", w
    return f"<{kind}>{html}</{kind}> ", shown


def test_extraction_of_made_pages(spark):
    made = [[made_page() for _ in range(4)] for _ in range(60)]
    df = spark.createDataFrame([(i, "".join(h for h, _ in parts), "x") for i, parts in enumerate(made)], "page_id long, html string, text string")
    for r in html_text.extract_text(df).collect():
        assert [w for w in r.text.split() if w != "-"] == [w for _, s in made[r.page_id] for w in s], df.collect()[r.page_id].html


def test_extraction_of_cells():
    see = html_text.visible_text
    assert see("<table><tr><td rowspan=2>a<td>b<tr><td>c<tr><td>d<td>e</table>") == "a  b\n   c\nd  e"
    assert see("<table><tr><td>k<td><ul><li>x<li>y</ul><td>1<tr><td>l<td>z<td>2</table>") == "k  - x  1\n   - y\nl  z    2"
    assert see('<div style="visibility:hidden">no<b style="visibility:visible">yes</b></div>') == "yes"
    assert see('<p title="the hidden gem">shown</p>') == "shown"


# --- vectors ----------------------------------------------------------------------------------------------------------
def test_neighbours_of_other_lengths_and_repeated_rows(spark):
    g = np.random.default_rng(3)
    rows = [(i, [float(x) for x in v]) for i, v in enumerate(np.round(g.standard_normal((150, 8)), 3))]
    odd = [(1000 + i, [float(x) for x in v]) for i, v in enumerate(np.round(g.standard_normal((30, 5)), 3))]
    df = spark.createDataFrame(rows + odd + rows[:20] + [(2000, []), (2001, None)], "vec_id long, embedding array<float>").withColumn("score", F.lit(1)).withColumn("rank", F.lit(2))
    for part in (rows, odd):
        v = np.array([x for _, x in part], np.float32).astype(float)
        ids = np.array([i for i, _ in part])
        got = {}
        for r in ann.nearest(df, F.col("vec_id") % 10 == 0, 5).collect():
            got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
        for q in ids[ids % 10 == 0]:
            d = np.sqrt(((v - v[ids == q][0]) ** 2).sum(1))
            order = [int(i) for _, i in sorted((x, i) for x, i in zip(d, ids) if i != q)[:5]]
            if part is odd:
                assert [i for _, i, _ in sorted(got[q])] == order
            assert all(abs(s - d[ids == i][0]) < 1e-6 for _, i, s in got[q]) and len(got[q]) == 5
    assert 2000 not in got


def test_recall_of_neighbours_on_the_embeddings(spark):
    rows = table(spark, "embeddings").select("vec_id", "embedding").collect()
    ids, v = np.array([r.vec_id for r in rows]), np.array([r.embedding for r in rows], float)
    got = {}
    for r in queries.op7_nearest_neighbours(spark, SMALL).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    hits = sum(len(got[q] & {int(i) for _, i in sorted((x, i) for x, i in zip(((v - v[ids == q][0]) ** 2).sum(1), ids) if i != q)[:10]}) for q in got)
    assert len(got) == sum(ids % 100 == 0) and hits >= 0.9 * 10 * len(got)


# --- near copies ------------------------------------------------------------------------------------------------------
def test_blocks_by_bytes_and_rows_without_id(spark):
    base = words(80).split()
    texts = []
    for i in range(90):
        w = list(base)
        for _ in range(i % 4):
            w[rnd.randrange(80)] = f"x{i}"
        texts.append(" ".join(w))
    sets = [frozenset(ngram_join.shingles(t).tolist()) for t in texts]
    links = {i: len({t for t in sets if t != s and len(s & t) >= 0.8 * len(s | t) - 1e-9}) for i, s in enumerate(sets)}
    df = spark.createDataFrame([*enumerate(texts), (None, texts[0]), (None, None)], "doc_id long, text string").withColumn("leaf", F.lit(1))
    rows = ngram_join.ngram_join(df, block_bytes=4000).collect()
    assert {r.doc_id: r.n_links for r in rows if r.doc_id is not None} == links and sum(r.doc_id is None for r in rows) == 2
    assert all(r.class_id is None for r in rows if r.doc_id is None)


def test_repeats_of_rows_without_or_with_repeated_id(spark):
    long = words(90)
    df = spark.createDataFrame([(1, long), (None, long), (2, words(90)), (2, words(5) + long), (3, None)], "doc_id long, text string").withColumn("name", F.lit(1))
    got = sorted(((r.doc_id or 0, r.n_bytes, r.n_removed) for r in suffix_dedup.suffix_dedup(df).collect()), key=str)
    n = len(long)
    assert sorted(x[2] for x in got) == [0, 0, n, n, n] and len(got) == 5 and sum(x[0] == 0 for x in got) == 1


# --- empty tables, clashing columns -----------------------------------------------------------------------------------
def test_empty_tables_and_clashing_columns(spark):
    clash = [F.lit(i).alias(c) for i, c in enumerate(("n_lines", "score", "rate", "gap", "ids", "spans", "keep_text", "at", "key", "b", "w", "p_x"))]
    docs = spark.createDataFrame([(1, "a b c", "s"), (1, "a b c", "s"), (None, None, None), (2, "", "t")], "doc_id long, text string, source string").select("*", *clash)
    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 1)], "doc_id long, quality int, toxic int")
    pages = spark.createDataFrame([(1, "<p>x"), (1, "<p>x"), (None, None)], "page_id long, html string").withColumn("text", F.lit("t")).withColumn("n_chars", F.lit(1))
    vecs = spark.createDataFrame([(100, [1.0, 2.0]), (2, [2.0, 1.0]), (2, [2.0, 1.0])], "vec_id long, embedding array<float>").withColumn("rank", F.lit(1)).withColumn("score", F.lit(1)).withColumn("list", F.lit(1))
    q = F.col("vec_id") % 100 == 0
    runs = {
        "op1": (lambda d: suffix_dedup.suffix_dedup(d), docs, 4), "op2": (lambda d: line_dedup.line_dedup(d), docs, 4), "op3": (lambda d: toxicity.toxicity(d, labels), docs, 4),
        "op4": (html_text.extract_text, pages, 3), "op5": (lambda d: secrets.secret_scan(d, RANKS, PATTERN), docs, 4), "op6": (lambda d: bpe.bpe_encode(d, RANKS, PATTERN), docs, 4),
        "op7": (lambda d: ann.nearest(d, q, 3), vecs, 1), "op8": (ngram_join.ngram_join, docs, 4), "op9": (lambda d: topk.exact_topk(d, q, 3), vecs, 1), "op10": (lambda d: mixing.mix(d, labels, keep=("text", "rate")), docs, 4),
    }
    for name, (run, df, n) in runs.items():
        assert run(df).count() == n, name
        assert run(df.limit(0)).count() == 0, name


# --- pipeline ---------------------------------------------------------------------------------------------------------
def test_pipeline_against_its_parts(spark, tmp_path):
    import tiktoken

    pipeline = pytest.importorskip("corpus_pipeline")
    base = [words(60) for _ in range(5)]
    rows = []
    for i in range(150):
        text = rnd.choice(base) if i % 5 == 0 else words(40)
        if i % 5 == 0 and i % 10:
            text = text.replace(" ", "  ", 3) + " tail"
        if i % 6 == 1:
            text = "vile foul " + text + " nasty"
        rows.append((i, text + "\nshared footer line", "en", f"s{i % 12}", 0))
    rows += [rows[3], rows[3], (None, "no name at all", "en", None, 0), (500, None, None, None, 0), (501, "", "en", "s1", 0)]
    con = duckdb.connect()
    con.execute("CREATE TABLE d (doc_id BIGINT, text VARCHAR, lang VARCHAR, source VARCHAR, n_chars BIGINT)")
    con.executemany("INSERT INTO d VALUES (?, ?, ?, ?, ?)", rows)
    con.execute("CREATE TABLE l AS SELECT DISTINCT doc_id, 1 AS quality, CASE WHEN contains(text, 'vile') THEN 1 ELSE 0 END AS toxic FROM d WHERE doc_id < 150")
    for t, name in (("d", "documents"), ("l", "labels")):
        con.execute(f"COPY {t} TO '{tmp_path}/{name}.parquet' (FORMAT parquet)")
    sf = str(tmp_path)
    got = sorted((r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256) if r.doc_id is not None else (-1, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in pipeline.run(spark, sf).collect())
    kept = [r for r in rows if "vile" not in (r[1] or "")]
    sites: dict = {}
    first: dict = {}
    for i, t, _, site, _ in kept:
        if i is not None and t is not None:
            for at, x in enumerate(t.split("\n")):
                if x.strip():
                    sites.setdefault(x.strip(), set()).add(site)
                    first[x.strip()] = min(first.get(x.strip(), (i, at)), (i, at))
    lined = []
    for i, t, *rest in kept:
        if i is not None and t is not None:
            t = "\n".join(x for at, x in enumerate(t.split("\n")) if not x.strip() or len(sites[x.strip()]) < 8 or first[x.strip()] == (i, at))
        lined.append((i, t, *rest))
    grams = {i: frozenset(ngram_join.shingles(t).tolist()) for i, t, *_ in lined if i is not None}
    up = {i: i for i in grams}
    while True:
        new = {i: min([up[i], *(up[j] for j in grams if grams[i] and grams[j] and len(grams[i] & grams[j]) >= 0.8 * len(grams[i] | grams[j]))]) for i in grams}
        if new == up:
            break
        up = new
    single = [r for r in lined if r[0] is None or up[r[0]] == r[0]]
    df = spark.createDataFrame([(i, t) for i, t, *_ in single], "doc_id long, text string")
    rated = mixing.mix(df, spark.read.parquet(f"{sf}/labels.parquet"), keep=("text",)).withColumn("n", mixing.copies(F.col("doc_id"), F.col("rate"))).collect()
    tok = tiktoken.Encoding("t", pat_str=PATTERN, mergeable_ranks=secrets.load_ranks(RANKS), special_tokens={})
    want = []
    for r in rated:
        ids, raw = tok.encode_ordinary(r.keep_text or ""), (r.keep_text or "").encode()
        want += [(-1 if r.doc_id is None else r.doc_id, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(raw).hexdigest())] * r.n
    assert got == sorted(want) and 40 < len(got) < 130
    con.execute(f"COPY (SELECT * FROM d LIMIT 0) TO '{tmp_path}/documents.parquet' (FORMAT parquet)")
    assert pipeline.run(spark, sf).count() == 0
