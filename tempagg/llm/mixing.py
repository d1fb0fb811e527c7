"""Mixing sources to target weights by soft membership; DataFrame functions only.

1. A multinomial naive Bayes classifier over hashed words and word forms is fitted on labelled rows; each document gets posteriors of
   the domains (tempered, so that long texts stay soft).
2. Document rates r >= 0 are fitted so that the expected domain totals, sum of r * tokens * posterior, match target totals:
   projected gradient on least squares from r = 1, the gradient scaled by the documents' tokens and, in the space of the
   domains, by the inverse of the totals' second moments over documents that still have a rate.  So a domain's gap is
   closed without a pull that would keep some of it, and rates move no more than that takes.  A round is one aggregation
   to a handful of sums, which alone reach the driver; a step that does not lessen the gap is halved.
"""

from __future__ import annotations

import json
import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tempagg.runtime import materialize

FIT_ROWS, BUCKETS, FORMS, TEMPER, ROUNDS, TOLERANCE = 20_000, 2048, 256, 200.0, 40, 1e-3
#: Domains are classes of the labelled table; a factor of 1 keeps a domain's tokens, 0.5 halves them.
DOMAIN = "concat('q', quality, 't', toxic)"
FACTORS = {"q1t0": 1.0, "q0t0": 0.5, "q1t1": 0.25, "q0t1": 0.25}


def words(text: Column) -> Column:
    return F.filter(F.split(F.coalesce(text, F.lit("")), r"\s+"), lambda w: w != "")


def _bucket(w: Column, buckets: int) -> Column:
    return F.pmod(F.xxhash64(w), F.lit(buckets)).cast("int")


def _form(w: Column, before: Column) -> Column:
    """How a word is written: its last sign if that is no letter, all in capitals or not, the word before again or not."""
    last = F.right(w, F.lit(1))
    capitals = (F.length(w) > 1) & (w == F.upper(w)) & (w != F.lower(w))
    return F.concat(F.when(F.lower(last) == F.upper(last), last).otherwise(""), F.when(capitals, "U").otherwise(""), F.when(w.eqNullSafe(before), "R").otherwise(""))


def _places(w: str, buckets: int) -> Column:
    """Buckets of the words in column ``w``, and after these those of their forms."""
    form = lambda x, i: F.lit(buckets) + _bucket(_form(x, F.get(F.col(w), i - 1)), FORMS)
    return F.concat(F.transform(w, lambda x: _bucket(F.lower(x), buckets)), F.transform(w, form))


def fit_domains(docs: DataFrame, labels: DataFrame, domain: str = DOMAIN, fit_rows: int = FIT_ROWS, buckets: int = BUCKETS) -> dict[str, tuple[float, list[float]]]:
    """Domain -> (log prior, log probabilities of word buckets), from at most ``fit_rows`` labelled rows."""
    known = labels.select("doc_id", F.expr(domain).alias("domain")).where("doc_id is not null and domain is not null").groupBy("doc_id").agg(F.min("domain").alias("domain"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(fit_rows)
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    tally = rows.select("domain", words(F.col("text")).alias("w")).select("domain", _places("w", buckets).alias("b")).select("domain", F.explode_outer("b").alias("b")).groupBy("domain", "b").agg(F.count("*").alias("n"))
    sizes = {r.domain: r.n for r in rows.groupBy("domain").agg(F.count("*").alias("n")).collect()}
    counts = {d: [0.5] * (buckets + FORMS) for d in sorted(sizes)}
    for r in tally.where("b is not null").collect():  # domains x (buckets + FORMS) rows at most
        counts[r.domain][r.b] += r.n
    total = sum(sizes.values())
    return {d: (math.log(sizes[d] / total), [math.log(x / sum(c)) for x in c]) for d, c in ((d, counts[d]) for d in counts)}


def _total(table: Column) -> Column:
    return F.aggregate("b", F.lit(0.0), lambda a, i: a + F.get(table, i))


def posteriors(docs: DataFrame, model: dict, buckets: int = BUCKETS, temper: float = TEMPER, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_tokens, a column p_<domain> for each domain, which sum to 1, and the columns ``keep`` as keep_<name>."""
    names = list(model)
    kept = [f"keep_{c}" for c in keep]
    base = docs.select("doc_id", words(F.col("text")).alias("w"), *[F.col(c).alias(f"keep_{c}") for c in keep])
    base = base.select("doc_id", F.size("w").cast("long").alias("n_tokens"), _places("w", buckets).alias("b"), *kept)
    if not names:
        return base.select("doc_id", "n_tokens", *kept)
    first = model[names[0]][1]
    table = lambda d: F.from_json(F.lit(json.dumps([round(x - y, 9) for x, y in zip(model[d][1], first)])), "array<double>")
    fair = F.least(F.lit(1.0), F.lit(temper) / F.greatest(F.col("n_tokens"), F.lit(1)))
    sums = [F.lit(model[names[0]][0])] + [F.lit(model[d][0]) + fair * _total(table(d)) for d in names[1:]]
    z = base.select("doc_id", "n_tokens", *[s.alias(f"z{i}") for i, s in enumerate(sums)], *kept)
    top = F.greatest(*[F.col(f"z{i}") for i in range(len(names))]) if len(names) > 1 else F.col("z0")
    e = [F.exp(F.col(f"z{i}") - top) for i in range(len(names))]
    total = sum(e[1:], e[0])
    return z.select("doc_id", "n_tokens", *[(x / total).alias(f"p_{d}") for x, d in zip(e, names)], *kept)


def _domains(df: DataFrame) -> list[str]:
    return [c[2:] for c in df.columns if c.startswith("p_")]


def _sums(post: DataFrame, rate: Column, names: list[str]) -> tuple[list[float], list[list[float]]]:
    """(expected domain totals at a rate, second moments of the posteriors by tokens over documents with a rate above 0)."""
    live = F.when(rate > 0, F.col("n_tokens").cast("double")).otherwise(0.0)
    p = [F.col(f"p_{d}") for d in names]
    pairs = [(i, j) for i in range(len(names)) for j in range(i, len(names))]
    got = post.agg(*[F.coalesce(F.sum(rate * F.col("n_tokens") * x), F.lit(0.0)) for x in p], *[F.coalesce(F.sum(live * p[i] * p[j]), F.lit(0.0)) for i, j in pairs]).first()
    square = [[0.0] * len(names) for _ in names]
    for (i, j), x in zip(pairs, got[len(names) :]):
        square[i][j] = square[j][i] = x
    return list(got[: len(names)]), square


def _solve(a: list[list[float]], b: list[float]) -> list[float]:
    """x with a x = b for a small positive semidefinite a, by elimination; a trace of the diagonal keeps it regular."""
    n = len(b)
    m = [[*row, y] for row, y in zip(a, b)]
    for i in range(n):
        m[i][i] += 1e-9 * max(1e-12, max(a[k][k] for k in range(n)))
    for i in range(n):
        top = max(range(i, n), key=lambda r: abs(m[r][i]))
        m[i], m[top] = m[top], m[i]
        for r in range(n):
            if r != i and m[r][i]:
                f = m[r][i] / m[i][i]
                m[r] = [x - f * y for x, y in zip(m[r], m[i])]
    return [m[i][n] / m[i][i] for i in range(n)]


def gaps(totals: list[float], targets: list[float], base: list[float]) -> list[float]:
    """Each domain's distance from its target, as a share of the target (of the present total where the target is 0)."""
    return [abs(x - t) / (t or b or 1.0) for x, t, b in zip(totals, targets, base)]


def fit_rates(post: DataFrame, targets: dict[str, float], rounds: int = ROUNDS, tolerance: float = TOLERANCE) -> DataFrame:
    """``post`` with columns ``rate``, nonnegative, with expected domain totals at ``targets``, and ``gap``.

    Domains are the p_ columns; a domain without target keeps its total.  ``gap`` is the worst domain's distance from its target
    as a share of it, the same in every row: up to ``tolerance`` where the targets can be met within ``rounds`` rounds, more
    where no rates meet them (a domain that always comes with another cannot be had alone).
    """
    names = _domains(post)
    rate = F.lit(1.0)
    if not names:
        return post.withColumns({"rate": rate, "gap": F.lit(0.0)})
    now, square = _sums(post, rate, names)
    base, want = now, [targets.get(d, x) for d, x in zip(names, now)]
    miss = lambda at: sum(((x - t) / (b or 1.0)) ** 2 for x, t, b in zip(at, want, base))
    scale = 1.0
    for _ in range(rounds):
        if max(gaps(now, want, base)) <= tolerance:
            break
        # The scaled gradient of the squared gap: a document moves by its posteriors' share in it.
        slope = [round(scale * x, 15) for x in _solve(square, [x - t for x, t in zip(now, want)])]
        moved = F.greatest(F.lit(0.0), rate - sum((F.col(f"p_{d}") * F.lit(g) for d, g in zip(names, slope)), F.lit(0.0)))
        there, next_square = _sums(post, moved, names)
        if miss(there) < miss(now):
            rate, now, square, scale = moved, there, next_square, min(1.0, scale * 2)
        else:
            scale /= 2
    return post.withColumns({"rate": rate, "gap": F.lit(float(max(gaps(now, want, base))))})


def mix(docs: DataFrame, labels: DataFrame, factors: dict[str, float] | None = None, targets: dict[str, float] | None = None, domain: str = DOMAIN, fit_rows: int = FIT_ROWS, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_tokens, p_<domain>…, rate, gap of every document, and the columns ``keep`` as keep_<name>.

    ``targets``: wanted token totals by domain; else the present expected totals times ``factors`` (1 where none is
    given).  Null or empty text has 0 tokens and the priors for posteriors; null doc_ids pass; one row for each input row,
    repeated ones included, and equal texts get equal rates.  Without usable labels there are no domains and every rate is
    1.  Labels with a null domain are left out; of several labels of a document the least counts.  Empty tables give an
    empty result; other columns are ignored.  Classifier: at most ``fit_rows`` labelled rows.  Rates: all rows.
    """
    post = materialize(posteriors(docs, fit_domains(docs, labels, domain, fit_rows), keep=keep), "posteriors")
    names = _domains(post)
    if targets is None and names:
        now = post.agg(*[F.coalesce(F.sum(F.col("n_tokens") * F.col(f"p_{d}")), F.lit(0.0)).alias(d) for d in names]).first()
        factors = FACTORS if factors is None else factors
        targets = {d: now[d] * factors.get(d, 1.0) for d in names}
    return fit_rates(post, targets or {})


def copies(doc_id: Column, rate: Column) -> Column:
    """How often a document is taken: the whole part of its rate, and one more with the rest's chance, fixed by its id."""
    chance = F.pmod(F.xxhash64(F.lit("mix"), doc_id), F.lit(1 << 30)) / float(1 << 30)
    return F.floor(rate + chance).cast("int")
