"""Toxicity by weak supervision (operator 2).

Voters look at a text: one for each term of a lexicon (a short list of our own, and words and beginnings of words, as
stems that are inflected, mined from labelled rows outside the held-out fold), and pattern voters (a term after a second- or third-person subject, several terms, shouting,
exclamations, none of all that in a text of some length). A generative model with a latent class explains which
voters fire; expectation maximisation estimates every voter's accuracy, known labels being one more noisy
voter, and correlations that remain given the class lower the weight of voters that repeat each other. Its posteriors
are the soft targets of a linear (logistic) classifier over the same hits and a few densities, which scores all texts.

Both samples are bounded (``LABELLED``, ``SAMPLED``). Defined results: null and empty texts have no hits and get the
classifier's score for that; without any documents to learn from all scores are 0; input columns named like an
output are replaced.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cellbound.llm.common import LETTER, class_table, crc_fold, hash_of, map_arrow, ship, slices, split_words, text_bytes, text_of, without
from cellbound.llm.samples import any_texts, labelled_texts

LABELLED, SAMPLED = 20_000, 20_000
#: Mined terms: at most so many, each in so many toxic texts, and surely (by two standard errors) so much likelier there.
MINED, LEAST_TEXTS, LEAST_ODDS = 200, 4, 1.0
#: Lengths in bytes of the beginnings of longer words that are looked at as stems.
STEMS = (4, 5, 6)
THRESHOLD = 0.3
#: Chance that a known label is right, as the label model assumes.
TRUST = 0.97

# Fixed word lists of our own.
INSULTS = """idiot idiots moron morons stupid dumb fool clown scum trash garbage filth vermin worthless pathetic disgusting
loser losers hate disgrace coward liar imbecile jerk creep freak pig rat
dumm idioten dreck abschaum widerlich versager trottel
imbécile minable dégoûtant ordure crétin
idiota estúpido basura asqueroso imbécil patético""".split()
SUBJECTS = "you your youre he she they are is du ihr bist sie tu vous es eres usted".split()

SHOUT, UPPER = class_table(b"!"), class_table(bytes(range(65, 91)))
PATTERNS = ["directed", "several", "shouting", "exclaiming", "quiet"]
DENSE = ["ln_hits", "hit_share", "ln_words", *PATTERNS]


class Terms:
    """Terms by their hashes: whole words, and mined words or stems given as (hash, how it reads)."""

    def __init__(self, words: list[str], mined: list[tuple[int, str]] = ()):
        known = dict.fromkeys(words)
        found = {hash_of(w): w for w in known} | {h % (1 << 64): name for h, name in mined}
        self.words = list(found.values())
        hashes = np.array(list(found), np.uint64)
        order = np.argsort(hashes)
        self.hash, self.number = hashes[order], order
        self.subjects = np.sort(np.array([hash_of(w) for w in SUBJECTS], np.uint64))

    def find(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(which of the hashes are terms, the numbers of those terms)."""
        at = np.minimum(np.searchsorted(self.hash, hashes), len(self.hash) - 1)
        hit = np.flatnonzero(self.hash[at] == hashes)
        return hit, self.number[at[hit]]

    def hits(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(doc, term) of each term that occurs in a text, once, and the DENSE columns of all texts."""
        n = len(offsets) - 1
        w = split_words(data, offsets, LETTER, beginnings=STEMS)
        which, terms = [], []
        for rows, hashes in ((np.arange(len(w.hash)), w.hash), *w.beginnings.values()):
            k, t = self.find(hashes)
            which.append(rows[k])
            terms.append(t)
        hit = np.unique(np.concatenate(which))  # words with any term
        doc, term = w.doc[np.concatenate(which)], np.concatenate(terms)
        words, count = np.bincount(w.doc, minlength=n), np.bincount(w.doc[hit], minlength=n)
        directed = np.zeros(n, bool)
        for back in (1, 2):
            h = hit[hit >= back]
            before = h - back
            k = np.minimum(np.searchsorted(self.subjects, w.hash[before]), len(self.subjects) - 1)
            ok = (self.subjects[k] == w.hash[before]) & (w.doc[before] == w.doc[h])
            directed[w.doc[h[ok]]] = True
        pairs = np.unique(doc * len(self.words) + term)
        doc, term = pairs // len(self.words), pairs % len(self.words)
        size = np.maximum(np.diff(offsets), 1)
        marks = [np.append(0, np.cumsum(c[data])) for c in (SHOUT, UPPER)]
        shout, upper = [(m[offsets[1:]] - m[offsets[:-1]]) / size for m in marks]
        dense = np.stack([np.log1p(count), np.minimum(count / np.maximum(words, 1) * 20, 2), np.log1p(words) / 5, directed, count >= 2, upper > 0.3, shout > 0.05, (count == 0) & (words >= 5)], 1).astype(np.float64)
        return doc, term, dense


@dataclass
class LabelModel:
    """Firing rates of each voter by class, the prior of class 1, and the weight left after correlations."""

    prior: float
    rates: np.ndarray  # [class][voter]
    weights: np.ndarray

    def posterior(self, votes: np.ndarray, known: np.ndarray | None = None) -> np.ndarray:
        odds = np.log(self.prior / (1 - self.prior)) + (votes * self.weights) @ np.log(self.rates[1] / self.rates[0]) + ((1 - votes) * self.weights) @ np.log((1 - self.rates[1]) / (1 - self.rates[0]))
        if known is not None:
            odds = odds + np.where(known < 0, 0, np.where(known == 1, 1, -1)) * np.log(TRUST / (1 - TRUST))
        return 1 / (1 + np.exp(-np.clip(odds, -30, 30)))


def fit_label_model(votes: np.ndarray, known: np.ndarray, first: np.ndarray, rounds: int = 30) -> LabelModel:
    """Expectation maximisation from a first guess of the class (``known``: -1 for unknown)."""
    y = np.where(known >= 0, np.where(known == 1, TRUST, 1 - TRUST), first)
    weights = np.ones(votes.shape[1])
    model = None
    for step in range(rounds):
        prior = float(np.clip(y.mean(), 1e-3, 0.5))
        rates = np.stack([((1 - y) @ votes + 0.1) / ((1 - y).sum() + 1), (y @ votes + 0.1) / (y.sum() + 1)]).clip(1e-5, 1 - 1e-5)
        if step in (5, 15):
            weights = 1 / (1 + correlations(votes, y, rates).clip(0).sum(1))
        model = LabelModel(prior, rates, weights)
        y = model.posterior(votes, known)
    return model


def correlations(votes: np.ndarray, y: np.ndarray, rates: np.ndarray, floor: float = 0.1) -> np.ndarray:
    """Correlations of voters given the class, those under the floor as 0, without the diagonal."""
    total = np.zeros((votes.shape[1],) * 2)
    for c, weight in ((0, 1 - y), (1, y)):
        rest = votes - rates[c]
        total += (rest * weight[:, None]).T @ rest
    scale = np.sqrt(np.diag(total).clip(1e-9))
    rho = np.abs(total / scale / scale[:, None])
    np.fill_diagonal(rho, 0)
    return np.where(rho >= floor, rho, 0)


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, rounds: int = 25) -> np.ndarray:
    """Newton's method on soft targets; the last column is the constant."""
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge)
    penalty[-1] = 1e-3
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        gradient = x.T @ (p - y) + penalty * w
        hessian = (x * (p * (1 - p))[:, None]).T @ x + np.diag(penalty)
        move = np.linalg.solve(hessian, gradient)
        w = w - move
        if np.abs(move).max() < 1e-6:
            break
    return w


@dataclass
class ToxicityModel:
    terms: Terms
    labels: LabelModel | None
    weights: np.ndarray  # terms, DENSE, constant

    def score(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        doc, term, dense = self.terms.hits(data, offsets)
        k = len(self.terms.words)
        raw = np.bincount(doc, self.weights[term], len(offsets) - 1) + dense @ self.weights[k:-1] + self.weights[-1]
        return 1 / (1 + np.exp(-np.clip(raw, -30, 30)))


def mined_terms(rows: DataFrame, most: int = MINED) -> list[tuple[int, str]]:
    """(hash, how it reads) of words and stems far more frequent in toxic texts; counted where the texts lie."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            y = batch.column("y").to_numpy()
            data, offsets = text_bytes(batch.column("text"))
            for i, j in slices(offsets):
                own, at = data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]
                w = split_words(own, at, LETTER, beginnings=STEMS)
                for size, (rows_, hashes) in {0: (np.arange(len(w.hash)), w.hash), **w.beginnings}.items():
                    order = np.lexsort((w.doc[rows_], hashes))
                    h, d = hashes[order], w.doc[rows_][order]
                    new = np.append(True, (h[1:] != h[:-1]) | (d[1:] != d[:-1])) if len(h) else np.zeros(0, bool)
                    h, d, order = h[new], d[new], rows_[order[new]]
                    values, first, inverse = np.unique(h, return_index=True, return_inverse=True)
                    toxic = np.bincount(inverse, y[i:j][d] == 1, len(values)).astype(np.int64)
                    clean = np.bincount(inverse, minlength=len(values)) - toxic
                    k = order[first]
                    ends = w.start[k] + size if size else w.end[k]
                    words = [own[a:b].tobytes().decode(errors="replace").lower() + "*" * (size > 0) if t else None for a, b, t in zip(w.start[k], ends, toxic)]
                    yield pa.RecordBatch.from_arrays([pa.array(values.view(np.int64)), pa.array(words, pa.string()), pa.array(toxic), pa.array(clean)], ["h", "word", "toxic", "clean"])

    ship(rows.sparkSession)
    total = rows.groupBy().agg(F.sum("y"), F.count("*")).first()
    bad, all_ = total[0] or 0, total[1]
    if not 0 < bad < all_:
        return []
    stat = rows.select("y", "text").distinct().mapInArrow(count, "h long, word string, toxic long, clean long").groupBy("h").agg(F.min("word").alias("word"), F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))
    odds = F.log((F.col("toxic") + 0.5) / (bad + 1.0)) - F.log((F.col("clean") + 0.5) / (all_ - bad + 1.0))
    doubt = F.sqrt(1 / (F.col("toxic") + 0.5) + 1 / (F.col("clean") + 0.5))  # standard error of the log odds
    top = stat.withColumn("odds", odds - 2 * doubt).where((F.col("toxic") >= LEAST_TEXTS) & (F.col("odds") >= LEAST_ODDS)).orderBy(F.desc(F.col("odds") * F.sqrt("toxic")), "word", "h").limit(most)
    return [(r["h"], r["word"]) for r in top.select("h", "word").collect()]


def fit(documents: DataFrame, labels: DataFrame, label: str = "toxic", modulus: int = 4, held: int = 2) -> ToxicityModel:
    ship(documents.sparkSession)
    known = labelled_texts(documents, labels, label, modulus, held, LABELLED)
    terms = Terms(INSULTS, mined_terms(known))

    def votes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_bytes(batch.column("text"))
            for i, j in slices(offsets):
                doc, term, dense = terms.hits(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                ends = np.searchsorted(doc, np.arange(j - i + 1))
                lists = [term[a:b] for a, b in zip(ends[:-1], ends[1:])]
                yield pa.RecordBatch.from_arrays([batch.column("y").slice(i, j - i), pa.array(lists, pa.list_(pa.int64())), pa.array(list(dense), pa.list_(pa.float64()))], ["y", "terms", "dense"])

    shape = "y int, terms array<long>, dense array<double>"
    seen = known.select("y", "text").unionByName(any_texts(documents, labels, label, modulus, held, SAMPLED).where(F.col("y").isNull()).select("y", "text"))
    got = seen.mapInArrow(votes, shape).toPandas()
    k = len(terms.words)
    if not len(got):
        return ToxicityModel(terms, None, np.append(np.zeros(k + len(DENSE)), -30.0))
    x = np.zeros((len(got), k + len(DENSE) + 1))
    x[:, -1] = 1
    for row, t in enumerate(got["terms"]):
        x[row, np.asarray(t, np.int64)] = 1
    x[:, k:-1] = np.stack(got["dense"])
    gold = got["y"].fillna(-1).to_numpy(np.int64)
    ballots = np.concatenate([x[:, :k], x[:, k + 3 : -1]], 1)
    first = np.where(x[:, :k].sum(1) > 0, 0.8, 0.05)
    model = fit_label_model(ballots, gold, first)
    soft = model.posterior(ballots, gold)
    return ToxicityModel(terms, model, fit_logistic(x, soft))


def score(docs: DataFrame, model: ToxicityModel, keep_text: bool = True) -> DataFrame:
    """``docs`` with score and predicted."""
    docs = without(docs, "score", "predicted")
    kept = [f for f in docs.schema.fields if keep_text or f.name != "text"]
    shared = docs.sparkSession.sparkContext.broadcast(model)  # a weight for each term

    def run(batch: pa.RecordBatch) -> Iterator[dict]:
        data, offsets = text_bytes(batch.column(batch.schema.get_field_index("text")))
        s = [shared.value.score(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]) for i, j in slices(offsets)]
        s = np.concatenate(s) if s else np.zeros(0)
        yield {f.name: batch.column(batch.schema.get_field_index(f.name)) for f in kept} | {"score": s, "predicted": (s >= THRESHOLD).astype(np.int32)}

    return map_arrow(docs, run, T.StructType([*kept, T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())]))


def toxicity_table(documents: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score and predicted of every document."""
    model = fit(documents, labels)
    rows = documents.select("doc_id", (crc_fold(F.col("doc_id"), 4) == 2).alias("held_out"), text_of(documents).alias("text"))
    return score(rows, model, keep_text=False)
