"""Toxicity by weak supervision.

1. *Voters.*  Words and word beginnings that labelled training rows tie to the toxic class become lexicon and pattern
   voters; a few fixed ones (shouting, runs of marks, insults of four languages) join them.  A voter votes toxic where it
   fires and abstains elsewhere; the voters of a slice of the lexicon together vote clean where none of them fires.
2. *Label model.*  A generative model of the votes of training documents, labelled or not: a hidden class, how often each
   voter fires in either class (hence its accuracy), and the correlations between voters within a class, which discount
   voters that say the same thing.  Fitted by expectation maximisation on the votes alone.  Labels choose the voters and set
   the share of the toxic class; no label is a vote, and no row's posterior knows its label.
3. *Classifier.*  A logistic model over words and beginnings that the *posteriors* tie to a class, trained on the
   posteriors.  So it learns from unlabelled documents too, and words that no label ever showed.  It alone scores
   documents: language, source, doc_id and labels are no inputs.

Both fits use bounded samples, of least hash: ``fit_rows`` labelled documents choose voters, ``fit_rows`` documents of
the training fold carry votes.  Scoring reads every whole text.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tempagg.runtime import materialize, ship

FIT_ROWS = 20_000
#: Bounds of the fitted model: voters of the lexicon, words and beginnings of the classifier, clean voters.
MAX_VOTERS, MAX_FEATURES, SLICES = 400, 4000, 8
LONG_WORD = 40
WORD = re.compile(r"\w+")
# Mild insults for the seed voters, by language.
SEED = {
    "en": ("idiot", "moron", "stupid", "loser", "scum", "trash", "pathetic", "worthless", "disgusting", "clown", "dumb", "jerk"),
    "de": ("idiot", "trottel", "dummkopf", "depp", "abschaum", "arschloch", "versager", "blödmann"),
    "fr": ("idiot", "imbécile", "crétin", "connard", "abruti", "ordure", "salaud", "débile"),
    "es": ("idiota", "imbécil", "estúpido", "basura", "tonto", "asqueroso", "pendejo", "cabrón"),
}
_SEEDS = frozenset(w for ws in SEED.values() for w in ws)
_MARKS = re.compile(r"[!?]{3,}")
_SHOUT = re.compile(r"\b[A-Z]{4,}\b")
PATTERNS = ("seed", "marks", "shout")


def word_features(w: str) -> list[str]:
    """A word's features: itself (a digest in place of LONG_WORD letters or more) and its beginnings of four to six letters."""
    name = w if len(w) < LONG_WORD else "#" + hashlib.blake2b(w.encode("utf-8", "surrogatepass"), digest_size=8).hexdigest()
    return [name, *("^" + w[:n] for n in (4, 5, 6) if len(w) > n)]


def doc_features(text: str | None) -> set[str]:
    """Distinct features of a text; empty for null."""
    return {f for w in set(WORD.findall((text or "").lower())) for f in word_features(w)}


def pattern_votes(text: str | None) -> list[int]:
    """Which of the fixed voters fire."""
    text = text or ""
    return [int(bool(_SEEDS & set(WORD.findall(text.lower())))), int(bool(_MARKS.search(text))), int(len(_SHOUT.findall(text)) > 10)]


def _count(weigh):
    """Task side: summed weight (from 0 to 1 a document) and number of the documents with each feature; "" counts all."""

    def run(batches):
        heavy, every = Counter(), Counter()

        def out():
            names = list(every)
            return pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array([float(heavy[f]) for f in names], pa.float64()), pa.array([every[f] for f in names], pa.int64())], names=["f", "t", "n"])

        for batch in (b.slice(at, 1024) for b in batches for at in range(0, len(b), 1024)):
            texts = batch.column("text").to_pylist()
            sets = [doc_features(t) for t in texts]
            for fs, w in zip(sets, weigh(batch, texts, sets)):
                every.update(fs)
                every[""] += 1
                if w > 0.01:
                    for f in fs:
                        heavy[f] += w
                    heavy[""] += w
            if len(every) > 400_000:
                yield out()
                heavy.clear()
                every.clear()
        yield out()

    return run


def _tied(counts: DataFrame, most: int) -> tuple[float, float, list]:
    """(weight, documents, the features that go with the weight or against it the most, strongest first)."""
    whole = counts.where("f = ''").first()
    if whole is None or not 0 < whole.t < whole.n:
        return (0.0, 0, []) if whole is None else (whole.t, whole.n, [])
    base = whole.t / whole.n
    z = (F.col("t") - F.col("n") * base) / F.sqrt(F.col("n") * base * (1 - base))
    found = counts.where("f != '' and n >= 4").select("f", "t", "n", z.alias("z")).where("abs(z) > 4").orderBy(F.abs("z").desc(), "f").limit(most).collect()
    return whole.t, whole.n, found


class LabelModel:
    """Firing rates of voters in either class, their weights after correlations, and the posterior they give.

    ``rates[voter] = (share of clean documents where it fires, share of toxic ones)``.
    """

    def __init__(self, index: dict[str, int], share: float):
        self.index, self.share = index, share
        self.size = len(index) + SLICES + len(PATTERNS)

    def fires(self, texts: list, sets: list[set[str]]) -> np.ndarray:
        """Rows x voters, 1 where a voter fires: lexicon, clean slices, patterns."""
        n, m = len(texts), len(self.index)
        x = np.zeros((n, self.size), np.float32)
        for i, fs in enumerate(sets):
            x[i, [self.index[f] for f in fs if f in self.index]] = 1
            x[i, m + SLICES :] = pattern_votes(texts[i])
        for s in range(min(SLICES, m)):
            x[:, m + s] = 1 - x[:, s:m:SLICES].max(axis=1)
        return x

    def fit(self, x: np.ndarray, rounds: int = 30) -> LabelModel:
        n, m = x.shape
        lexicon = len(self.index)
        # To start with, a document is as toxic as it has votes among the most voted share of documents.
        votes = x[:, :lexicon].sum(1) + x[:, lexicon + SLICES :].sum(1)
        q = np.where(votes > 0, np.minimum(0.95, 0.5 + 0.15 * votes), 0.02)
        self.weight, self.correlation = np.ones(m), np.eye(m)
        for r in range(rounds):
            one = (q @ x + 0.05) / (q.sum() + 0.1)
            nil = ((1 - q) @ x + 0.05) / ((1 - q).sum() + 0.1)
            self.rates = np.stack([nil, one], axis=1)
            if r in (2, 10):
                c = np.zeros((m, m))
                for w, mean in ((q, one), (1 - q, nil)):
                    cov = (x * w[:, None]).T @ x / max(w.sum(), 1e-9) - np.outer(mean, mean)
                    d = np.sqrt(np.maximum(np.diag(cov), 1e-6))
                    c = np.maximum(c, cov / d[:, None] / d[None, :])
                np.fill_diagonal(c, 1)
                self.correlation, self.weight = c, 1 / np.where(c > 0.2, c, 0).sum(1)
            new = self.posterior(x)
            moved = np.abs(new - q).max()
            q = new
            if r > 10 and moved < 1e-4:
                break
        return self

    def posterior(self, x: np.ndarray) -> np.ndarray:
        nil, one = self.rates[:, 0], self.rates[:, 1]
        fired, not_ = np.log(one / nil), np.log((1 - one) / (1 - nil))
        z = np.log(self.share / (1 - self.share)) + x @ (self.weight * (fired - not_)) + (self.weight * not_).sum()
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))

    def accuracies(self) -> np.ndarray:
        """How often each voter is right where it votes: a slice votes clean, the others toxic."""
        toxic = self.share * self.rates[:, 1]
        right = toxic / (toxic + (1 - self.share) * self.rates[:, 0])
        m = len(self.index)
        right[m : m + SLICES] = 1 - right[m : m + SLICES]
        return right


def linear_fit(rows: np.ndarray, cols: np.ndarray, target: np.ndarray, width: int, rounds: int = 150, ridge: float = 0.05):
    """Logistic weights and bias on soft targets; features present (at rows, cols) or not; full-batch Adagrad."""
    n = len(target)
    w, b = np.zeros(width), float(np.log((target.mean() + 1e-3) / (1 - target.mean() + 1e-3)))
    gw, gb = np.full(width, 1e-3), 1e-3
    for _ in range(rounds):
        z = b + np.bincount(rows, w[cols], minlength=n)
        err = 1 / (1 + np.exp(-np.clip(z, -30, 30))) - target
        dw = np.bincount(cols, err[rows], minlength=width) + ridge * w
        db = err.sum()
        gw += dw * dw
        gb += db * db
        w -= 0.5 * dw / np.sqrt(gw)
        b -= 0.5 * db / np.sqrt(gb)
    return w, b


class Model:
    """A fitted classifier: weights of features and a bias; small, of a bounded size."""

    def __init__(self, weights: dict[str, float], bias: float):
        self.weights, self.bias = weights, bias

    def scorer(self):
        seen: dict[str, tuple] = {}
        weights, bias, find = self.weights, self.bias, WORD.findall

        def score(text: str | None) -> float:
            hit = set()
            for w in set(find((text or "").lower())):
                fs = seen.get(w)
                if fs is None:
                    if len(seen) > 400_000:
                        seen.clear()
                    fs = seen[w] = tuple(f for f in word_features(w) if f in weights)
                if fs:
                    hit.update(fs)
            z = bias + sum(weights[f] for f in sorted(hit))
            return 1 / (1 + float(np.exp(-max(-30.0, min(30.0, z)))))

        return score


def held_out(doc_id):
    return F.crc32(doc_id.cast("string")) % 5 == 0


def _texts_of(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """One row for each chosen id (a bounded frame) with its text, the least if rows repeat the id."""
    return docs.join(F.broadcast(ids), "doc_id").groupBy("doc_id", *[c for c in ids.columns if c != "doc_id"]).agg(F.min("text").alias("text"))


def _sparse(index: dict[str, int], weigh):
    """Task side: target and places of the known features of each document."""

    def run(batches):
        for batch in (b.slice(at, 1024) for b in batches for at in range(0, len(b), 1024)):
            texts = batch.column("text").to_pylist()
            sets = [doc_features(t) for t in texts]
            q = weigh(batch, texts, sets)
            yield pa.RecordBatch.from_arrays([pa.array(np.asarray(q, float)), pa.array([sorted(index[f] for f in fs if f in index) for fs in sets], pa.list_(pa.int32()))], names=["q", "fs"])

    return run


def fit_label_model(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> tuple[LabelModel | float, DataFrame]:
    """(the label model, or the share of toxic labels where no voter is found; the bounded sample it was fitted on)."""
    spark = docs.sparkSession
    ship(spark)
    docs = docs.select("doc_id", "text").where("doc_id is not null").where(~held_out(F.col("doc_id")))
    order = [F.xxhash64("doc_id"), F.col("doc_id")]
    known = labels.where("doc_id is not null and toxic in (0, 1)").where(~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    train = _texts_of(docs, known.orderBy(*order).limit(fit_rows))
    sample = _texts_of(docs, docs.select("doc_id").orderBy(*order).limit(fit_rows).distinct()).select("text")
    counts = train.select("toxic", "text").mapInArrow(_count(lambda b, texts, sets: b.column("toxic").to_pylist()), FEATURES)
    toxic, total, found = _tied(materialize(counts.groupBy("f").agg(F.sum("t").alias("t"), F.sum("n").alias("n")), "features"), MAX_FEATURES)
    share = toxic / total if total else 0.0
    lexicon = [r.f for r in found if r.z > 0 and r.t >= 0.8 * (r.n + 1)][:MAX_VOTERS]
    if not lexicon:
        return share, sample
    model = LabelModel({f: i for i, f in enumerate(lexicon)}, share)
    sample = materialize(sample, "sample")
    bare = spark.sparkContext.broadcast(model)

    def vote(batches):
        for batch in (b.slice(at, 1024) for b in batches for at in range(0, len(b), 1024)):
            texts = batch.column("text").to_pylist()
            x = bare.value.fires(texts, [doc_features(t) for t in texts]).astype(bool)
            yield pa.RecordBatch.from_arrays([pa.array([r.tobytes() for r in np.packbits(x, axis=1)], pa.binary())], names=["x"])

    packed = sample.mapInArrow(vote, "x binary").toArrow().column("x")  # at most fit_rows rows, a bit a voter
    bits = np.frombuffer(b"".join(packed.to_pylist()), np.uint8).reshape(len(packed), -1)
    return model.fit(np.unpackbits(bits, axis=1)[:, : model.size].astype(np.float32)), sample


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> Model:
    """The classifier, from bounded samples of the training fold.  Without usable labels or voters scores are constant."""
    judge, sample = fit_label_model(docs, labels, fit_rows)
    if isinstance(judge, float):
        return Model({}, float(np.clip(np.log((judge + 1e-9) / (1 - judge + 1e-9)), -20, 20)))
    shared = docs.sparkSession.sparkContext.broadcast(judge)
    posterior = lambda b, texts, sets: shared.value.posterior(shared.value.fires(texts, sets))
    counts = sample.mapInArrow(_count(posterior), FEATURES).groupBy("f").agg(F.sum("t").alias("t"), F.sum("n").alias("n"))
    _, _, found = _tied(materialize(counts, "features"), MAX_FEATURES)
    index = {r.f: i for i, r in enumerate(found)}
    if not index:
        return Model({}, float(np.log(judge.share / (1 - judge.share))))
    got = sample.mapInArrow(_sparse(index, posterior), "q double, fs array<int>").toArrow().combine_chunks()  # at most fit_rows rows
    fs = pa.chunked_array(got.column("fs").chunks, pa.list_(pa.int32())).combine_chunks()
    fs = fs if isinstance(fs, pa.ListArray) else pa.concat_arrays(fs.chunks)
    rows = np.repeat(np.arange(len(fs)), fs.value_lengths().to_numpy(zero_copy_only=False))
    w, b = linear_fit(rows, fs.flatten().to_numpy(zero_copy_only=False), got.column("q").to_numpy(), len(index))
    return Model({f: float(w[i]) for f, i in index.items() if abs(w[i]) > 1e-6}, float(b))


FEATURES = "f string, t double, n long"


def toxicity(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS, model: Model | None = None, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, held_out, score (0 to 1) and predicted (1 from 0.5 on) of every whole text, and the columns ``keep``.

    Null text counts as empty and gets the score of a text without features; rows with a null doc_id are scored, held_out
    null.  One row for each input row, repeated ones included; in a fit an id counts once, with its least text.  Labels with
    nulls or other values are left out of the fit; a document labelled twice counts as toxic if either label says so.
    Columns not named are ignored; empty tables give an empty result, or scores near 0 where only labels are missing.
    Ties in the choice of voters and features go to the lesser name.  ``fit_rows``, MAX_VOTERS and MAX_FEATURES bound what is
    fitted, not what is scored.
    """
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model or fit(docs, labels, fit_rows))

    def run(batches):
        score = shared.value.scorer()
        for batch in (b.slice(at, 1024) for b in batches for at in range(0, len(b), 1024)):
            s = [score(t) for t in batch.column("_text").to_pylist()]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in batch.schema.names if c != "_text"), pa.array(s, pa.float64())], names=[*(c for c in batch.schema.names if c != "_text"), "score"])

    cols = [c for c in keep if c != "doc_id"]
    base = docs.select(F.col("doc_id"), held_out(F.col("doc_id")).alias("held_out"), *[F.col(c).alias(f"keep_{c}") for c in cols], F.col("text").alias("_text"))
    schema = base.drop("_text").schema.add("score", "double", False)
    out = base.mapInArrow(run, schema)
    return out.select("doc_id", "held_out", "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), *[F.col(f"keep_{c}").alias(c) for c in cols])
