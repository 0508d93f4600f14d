"""Topic fusion: regions share topics over several word sets, with a prior that their features drive.

Rounds alternate between assigning topics to words and fitting the weights of the features. A round's state is the packed
documents with their topic counts, written to the checkpoint folder; what rounds share is the word-topic counts
(sets x topics x words, a few MB whatever the data), summed by topic and word in Spark and broadcast. Random numbers hang
on (seed, round, document), so another partitioning or a retried task draws the same.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.numerics import digamma_np, gammaln_np
from ..sources.io import checkpoint


@dataclass
class TopicModel:
    phi: list[np.ndarray]  # for each word set: topics x words
    eta: np.ndarray  # topics x features
    docs: DataFrame  # doc_id, features, topics (counts)
    word_sets: list[str]
    trace: list[float] = field(default_factory=list)  # log posterior after each round


def alpha(features: np.ndarray, eta: np.ndarray) -> np.ndarray:
    """Prior weight of each topic in each document."""
    return np.exp(np.clip(features @ eta.T, -30, 30))


def _rng(seed: int, round_: int, doc_id) -> np.random.Generator:
    return np.random.default_rng([seed, round_, int(doc_id) & 0xFFFFFFFF])


def whole_counts(n: np.ndarray, rng: np.random.Generator) -> np.ndarray:
    """Whole numbers with the given means: a fraction is rounded up with its own probability."""
    low = np.floor(n + 1e-9)
    return (low + (rng.random(len(n)) < n - low)).astype(int)


def token_weights(a: np.ndarray, own: np.ndarray, word: np.ndarray, totals: np.ndarray, beta: float, size: int) -> np.ndarray:
    """What a token's topic is drawn by, up to a factor: the prior and the document's topics, times the topic's share of the
    word in its word set; ``own``, ``word`` and ``totals`` don't count the token itself."""
    return (a + own) * (np.maximum(word, 0) + beta) / (np.maximum(totals, 0) + beta * size)


def _token_sweep(rng, a, last, topics, word_counts, s, w, beta: float):
    """New assignments (cells x topics) of a document's tokens: each leaves the counts, is drawn, and comes back.

    The word counts are those of the round's start, with the document's own changes since.
    """
    k = len(a)
    counts, totals = word_counts
    split, own = last.copy(), topics.copy()
    total = {j: totals[j].astype(float) for j in set(s.tolist())}
    for i in range(len(last)):
        j, size = int(s[i]), counts[s[i]].shape[1]
        word = counts[j][:, w[i]].astype(float)
        for old in np.repeat(np.arange(k), last[i].astype(int)):
            for x in (split[i], own, word, total[j]):
                x[old] -= 1
            p = token_weights(a, own, word, total[j], beta, size)
            new = rng.choice(k, p=p / p.sum())
            for x in (split[i], own, word, total[j]):
                x[new] += 1
    return split


def _assign(sampler: str, rng, p_of, n, a, topics, word_counts, s, w, beta, sweeps: int, last=None):
    """Topic counts (cells x topics) of one document.

    ``token``: each word's topic in turn from the prior, the document's counts and the shared word counts without the word
    itself (``last`` has the topics so far; the first round draws them from the prior and the topics' first words);
    ``cell``: a count is split at once by theta drawn from its posterior; ``expected``: counts are shared out by
    expectation, without chance. Counts that aren't whole are rounded at random, with the right mean.
    """
    k = len(a)
    if sampler == "expected":
        theta = a + topics
        for _ in range(sweeps):
            resp = p_of * theta
            split = n[:, None] * resp / resp.sum(1, keepdims=True)
            theta = a + split.sum(0)
        return split
    if sampler == "token" and last is not None:
        return _token_sweep(rng, a, last, topics, word_counts, s, w, beta)
    theta = a if sampler == "token" else rng.dirichlet(a + topics)
    whole = whole_counts(n, rng)
    split = np.zeros((len(n), k))
    for i, p in enumerate(p_of * theta):
        split[i] = rng.multinomial(whole[i], p / p.sum())
    return split


def fit(packed: DataFrame, word_sets: list[str], sizes: list[int], k: int = 10, sampler: str = "cell", rounds: int = 20, prior: str = "features", sigma2: float = 1.0, beta: float = 0.1, optimise_every: int = 5, evaluations: int = 20, doc_scope: str = "document", seed: int = 0, sweeps: int = 4, tolerance: float | None = None) -> TopicModel:
    """Alternate until ``rounds``, or with ``tolerance`` until convergence, which must come within ``rounds``: from one fit of
    the weights to the next, no topic's words move by more than it in total variation. ``prior``: "features", or "fixed" (symmetric 0.1, plain topic model).

    ``doc_scope="corpus"`` takes topic totals over all documents in the first factor, the literal reading.
    """
    spark = packed.sparkSession
    n_features = len(packed.select("features").first()[0])
    rng = np.random.default_rng(seed)
    eta = np.zeros((k, n_features))
    eta[:, 0] = np.log(0.1)
    phi = [rng.dirichlet(np.full(v, 5.0), size=k) for v in sizes]
    counts = [p * 1.0 for p in phi]
    corpus = np.zeros(k)
    last = phi
    state = checkpoint(packed.select("doc_id", "s", "w", "n", "features", F.array_repeat(F.lit(0.0), k).alias("topics")))
    trace: list[float] = []
    for round_ in range(rounds):
        shared = spark.sparkContext.broadcast((phi, counts, [c.sum(1) for c in counts], eta, corpus))

        def sample(frames, shared=shared, round_=round_):
            phi, counts, totals, eta, corpus = shared.value
            for frame in frames:
                topics, splits = [], []
                for r in frame.itertuples(index=False):
                    s, w, n = np.array(r.s), np.array(r.w), np.array(r.n, float)
                    f = np.array(r.features, float)
                    a = alpha(f[None], eta)[0] if prior == "features" else np.full(len(eta), 0.1)
                    start = corpus if doc_scope == "corpus" else np.array(r.topics, float)
                    p_of = np.array([phi[i][:, j] for i, j in zip(s, w, strict=True)])
                    last = np.array(r.split, float).reshape(len(n), -1) if round_ and sampler == "token" else None
                    split = _assign(sampler, _rng(seed, round_, r.doc_id), p_of, n, a, start, (counts, totals), s, w, beta, sweeps, last)
                    topics.append(split.sum(0))
                    splits.append(split.ravel())
                out = frame.drop(columns=["split"], errors="ignore")
                out["topics"], out["split"] = topics, splits
                yield out

        schema = "doc_id long, s array<int>, w array<int>, n array<double>, features array<double>, topics array<double>, split array<double>"
        state = checkpoint((state if sampler == "token" else state.drop("split")).mapInPandas(sample, schema))

        def tally(frames):
            total = [np.zeros((k, v)) for v in sizes]
            for frame in frames:
                for r in frame.itertuples(index=False):
                    split = np.array(r.split, float).reshape(-1, k)
                    for i, (s, w) in enumerate(zip(r.s, r.w, strict=True)):
                        total[s][:, w] += split[i]
            for s, x in enumerate(total):
                t, w = np.nonzero(x)
                yield pd.DataFrame({"s": np.full(len(t), s, np.int32), "t": t.astype(np.int32), "w": w.astype(np.int32), "n": x[t, w]})

        summed = state.select("s", "w", "split").mapInPandas(tally, "s int, t int, w int, n double").groupBy("s", "t", "w").agg(F.sum("n").alias("n")).toPandas()
        counts = [np.zeros((k, v)) for v in sizes]
        for s, rows in summed.groupby("s"):
            counts[s][rows["t"], rows["w"]] = rows["n"]
        phi = [(c + beta) / (c.sum(1, keepdims=True) + beta * c.shape[1]) for c in counts]
        corpus = sum(c.sum(1) for c in counts)
        if prior == "features" and (round_ + 1) % optimise_every == 0:
            eta, value = optimise(state, eta, sigma2, evaluations)
            trace.append(value)
        else:
            trace.append(posterior(state, [eta], sigma2)[0][0])
        if tolerance is not None and (round_ + 1) % optimise_every == 0:
            moved = max(float(np.abs(a - b).sum(1).max()) / 2 for a, b in zip(phi, last, strict=True))
            last = phi
            if moved <= tolerance:
                break
    else:
        if tolerance is not None:
            raise RuntimeError(f"topics still moved by {moved} after {rounds} rounds")
    return TopicModel(phi, eta, state.select("doc_id", "features", "topics"), word_sets, trace)


def posterior(state: DataFrame, etas: list[np.ndarray], sigma2: float = 1.0) -> list[tuple[float, np.ndarray]]:
    """Log posterior of the topic counts and its gradient, for several weight matrices in one pass over the documents."""
    shared = state.sparkSession.sparkContext.broadcast(etas)

    def run(frames):
        etas = shared.value
        value, grad = np.zeros(len(etas)), np.zeros((len(etas), *etas[0].shape))
        for frame in frames:
            if not len(frame):
                continue
            f, n = np.array(frame["features"].tolist(), float), np.array(frame["topics"].tolist(), float)
            for i, eta in enumerate(etas):
                a = alpha(f, eta)
                total, words = a.sum(1), n.sum(1)
                value[i] += (gammaln_np(total) - gammaln_np(total + words) + (gammaln_np(a + n) - gammaln_np(a)).sum(1)).sum()
                inner = (digamma_np(total) - digamma_np(total + words))[:, None] + digamma_np(a + n) - digamma_np(a)
                grad[i] += (a * inner).T @ f
        yield pd.DataFrame({"v": [value.tolist()], "g": [grad.ravel().tolist()]})

    rows = state.select("features", "topics").mapInPandas(run, "v array<double>, g array<double>")
    # element-wise sums over partitions, in Spark
    m, size = len(etas), etas[0].size
    v = rows.select(F.posexplode("v").alias("i", "x")).groupBy("i").agg(F.sum("x").alias("x")).orderBy("i").toPandas()["x"].to_numpy()
    g = rows.select(F.posexplode("g").alias("i", "x")).groupBy("i").agg(F.sum("x").alias("x")).orderBy("i").toPandas()["x"].to_numpy().reshape(m, size)
    out = []
    for i, eta in enumerate(etas):
        prior = -(eta**2).sum() / (2 * sigma2) - eta.size / 2 * np.log(2 * np.pi * sigma2)
        out.append((float(v[i] + prior), g[i].reshape(eta.shape) - eta / sigma2))
    return out


def optimise(state: DataFrame, eta: np.ndarray, sigma2: float = 1.0, evaluations: int = 20, lengths=(2.0, 1.0, 0.3, 0.1, 0.01)) -> tuple[np.ndarray, float]:
    """Quasi-Newton ascent with a dense inverse Hessian; a line search tries all its step lengths in one pass."""
    shape, x = eta.shape, eta.ravel().copy()
    (value, grad), inverse = posterior(state, [eta], sigma2)[0], np.eye(eta.size)
    g = grad.ravel()
    first = 1 / max(1.0, np.abs(g).max())
    inverse *= first
    used = 1
    while used < evaluations and np.abs(g).max() > 1e-4:
        step = inverse @ g
        if step @ g <= 0:
            inverse, step = np.eye(eta.size) * first, g * first
        tried = [x + s * step for s in lengths]
        results = posterior(state, [t.reshape(shape) for t in tried], sigma2)
        used += 1
        best = int(np.argmax([v for v, _ in results]))
        if results[best][0] <= value + 1e-9:
            break
        new_x, (new_value, new_grad) = tried[best], results[best]
        s, y = new_x - x, g - new_grad.ravel()  # of the negated function
        if (sy := s @ y) > 1e-12:
            rho, eye = 1 / sy, np.eye(len(s))
            left = eye - rho * np.outer(s, y)
            inverse = left @ inverse @ left.T + rho * np.outer(s, s)
        done = new_value - value < 1e-4 * abs(value) * 1e-2
        x, value, g = new_x, new_value, new_grad.ravel()
        if done:
            break
    return x.reshape(shape), value


def theta(model: TopicModel, prior: str = "features") -> DataFrame:
    """Topic mix of each document: (doc_id, theta)."""
    weights = [F.exp(F.aggregate(F.zip_with("features", F.array(*[F.lit(float(v)) for v in row]), lambda a, b: a * b), F.lit(0.0), lambda acc, v: acc + v)) for row in model.eta]
    a = F.array(*weights) if prior == "features" else F.array_repeat(F.lit(0.1), len(model.eta))
    raw = model.docs.select("doc_id", F.zip_with(a, "topics", lambda p, n: p + n).alias("raw"))
    total = raw.withColumn("total", F.aggregate("raw", F.lit(0.0), lambda acc, v: acc + v))
    return total.select("doc_id", F.zip_with("raw", F.array_repeat("total", len(model.eta)), lambda v, t: v / t).alias("theta"))


def phi_table(model: TopicModel, spark) -> DataFrame:
    rows = [(name, t, w, float(p)) for name, m in zip(model.word_sets, model.phi, strict=True) for t, row in enumerate(m) for w, p in enumerate(row)]
    return spark.createDataFrame(pd.DataFrame(rows, columns=["word_set", "topic", "word_id", "p"]), "word_set string, topic int, word_id int, p double")


def shares(model: TopicModel, word_set: str, prior: str = "features") -> DataFrame:
    """Share of each word of a set in each document: the topics' mixes weighed by the document's topic mix."""
    m = model.phi[model.word_sets.index(word_set)]
    words = F.array(*[F.array(*[F.lit(float(v)) for v in column]) for column in m.T])
    dot = F.transform(words, lambda col: F.aggregate(F.zip_with(col, F.col("theta"), lambda a, b: a * b), F.lit(0.0), lambda acc, v: acc + v))
    return theta(model, prior).select(F.col("doc_id"), F.posexplode(dot).alias("word_id", "share"))


def interval_shares(share_rows: DataFrame, n_categories: int) -> DataFrame:
    """Shares of the categories within each interval of the day: words are interval x category."""
    from pyspark.sql import Window

    rows = share_rows.withColumn("interval", F.floor(F.col("word_id") / n_categories).cast("int")).withColumn("category", (F.col("word_id") % n_categories).cast("string"))
    w = Window.partitionBy("doc_id", "interval")
    return rows.select("doc_id", "interval", "category", (F.col("share") / F.sum("share").over(w)).alias("share"))


def merged(cells: DataFrame, word_sets: list[str], sizes: list[int]) -> DataFrame:
    """All word sets as one: the ablation with a single word distribution for each topic."""
    shift = F.lit(0)
    at = 0
    for name, size in zip(word_sets, sizes, strict=True):
        shift = F.when(F.col("word_set") == name, at).otherwise(shift)
        at += size
    return cells.withColumn("word_id", F.col("word_id") + shift).withColumn("word_set", F.lit("all"))


def generate(seed: int, n_docs: int = 60, sizes=(20, 30), k: int = 4, n_features: int = 3, lengths=(400, 200), scale: float = 0.5, eta_sd: float = 0.7, beta: float = 0.15):
    """Planted data: (cells rows, feature rows, theta, phi) drawn from the model."""
    rng = np.random.default_rng(seed)
    f = np.hstack([np.ones((n_docs, 1)), rng.normal(size=(n_docs, n_features))])
    eta = rng.normal(scale=eta_sd, size=(k, n_features + 1))
    phi = [rng.dirichlet(np.full(v, beta), size=k) for v in sizes]
    mix = np.array([rng.dirichlet(scale * np.exp(x @ eta.T) + 1e-3) for x in f])
    cells = []
    for d in range(n_docs):
        for s, (m, n) in enumerate(zip(phi, lengths, strict=True)):
            z = rng.multinomial(n, mix[d])
            total = sum(rng.multinomial(c, m[t]) for t, c in enumerate(z))
            cells += [(d, s, w, int(c)) for w, c in enumerate(total) if c]
    return cells, [(d, x.tolist()) for d, x in enumerate(f)], mix, phi
