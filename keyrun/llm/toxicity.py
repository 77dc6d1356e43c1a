"""Toxicity by weak supervision.

Voters are lexicon entries (whole words and word beginnings) and patterns.  A
voter says toxic or clean where it fires and abstains elsewhere; which terms vote,
and for which side, is chosen by their precision on the training labels.  A
generative label model, fitted by expectation-maximisation, estimates from all
votes together how often each voter fires in either class (its accuracy) and which
voters depend on each other given the class; the evidence of dependent voters is
discounted.  The training label is one more voter there, whose accuracy is
estimated like the others'.  A linear classifier over word and word-beginning
features is trained on the posterior labels.  Scoring is one pass over whole texts.

Training reads only labelled rows outside the held-out fold: at most ``max_train``
different rows and ``max_bytes`` of text, in the order of a hash of ``doc_id``.  All
splits follow that hash, so the model depends on the rows and not on where they
lie.  The score never sees labels, lang, source or doc_id.

Defined results: a null text is empty and scores as the model's bias does;
repeated rows are scored one by one and train once; a null ``doc_id`` is not held
out; with no usable labels every score is the built-in lexicon's vote.
"""

from __future__ import annotations

import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bpe import _slices, trimmed

FOLDS = 5
MAX_TRAIN = 10_000
MAX_BYTES = 64 << 20

# Common insults, the seed lexicon of the voters.
SEEDS = ("idiot moron stupid dumb loser pathetic worthless trash scum clown disgusting garbage filth fool hate kill ugly jerk "
         "dummkopf trottel abschaum arschloch imbécile crétin ordure connard idiota imbécil basura estúpido").split()
PATTERNS = {"shouted_insult": re.compile(r"\b(?:you|vous|du|tú)\b[^.\n]{0,40}!{2,}", re.I), "direct_hate": re.compile(r"\b(?:i|we) hate\b", re.I)}
WORD = re.compile(r"[^\W\d_]+").findall
PREFIX = (4, 5, 6, 7)
EPOCHS = 120


def word_terms(word: str) -> list[str]:
    return ["w:" + word, *("p:" + word[:k] for k in PREFIX if len(word) > k)]


def terms(text: str) -> set[str]:
    """Whole words (``w:``) and word beginnings (``p:``) of a text."""
    out: set[str] = set()
    for w in set(WORD(text.lower())):
        out.update(word_terms(w))
    return out


def _begins(count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(numbers that occur, where the slice of each begins) in an array sorted by number."""
    found = np.flatnonzero(count)
    return found, (np.cumsum(count) - count)[found]


def _slice_sums(value: np.ndarray, index: np.ndarray, begin: np.ndarray, step: int = 1 << 18) -> np.ndarray:
    """Sums of ``value[index]`` over the slices from each of ``begin`` to the next, some ``step`` items at a time."""
    out = np.zeros(len(begin))
    cuts = np.unique(np.append(np.searchsorted(begin, np.arange(0, len(index), step)), len(begin)))
    for lo, hi in zip(cuts[:-1], cuts[1:]):
        a, e = begin[lo], begin[hi] if hi < len(begin) else len(index)
        out[lo:hi] = np.add.reduceat(value[index[a:e]], begin[lo:hi] - a)
    return out


class Model:
    """Voter choice, label model and classifier; small and picklable."""

    def __init__(self, max_voters: int = 400, min_docs: int = 4, rounds: int = 30):
        self.max_voters, self.min_docs, self.rounds = max_voters, min_docs, rounds
        self.weights: dict[str, float] = {}
        self.strong: set[str] = set()
        self.bias, self.voters = -3.0, ["w:" + s for s in SEEDS]

    def fit(self, texts: list[str], labels: list[int], keys: list[int] | None = None) -> Model:
        """Fit on three quarters, choose the decision shift on the last, then fit on all.
        ``keys`` (hashes of the rows' ids) decide the quarters."""
        y = np.array(labels, float)
        if not len(y) or y.min() == y.max():
            self.weights = {"w:" + s: 6.0 for s in SEEDS}
            self.strong = set(self.weights)
            return self
        shapes = np.array([[bool(p.search(t)) for p in PATTERNS.values()] for t in texts], float)
        rows = self._index(texts)
        shift, held = 0.0, (np.arange(len(y)) if keys is None else np.array(keys, np.int64)) % 4 == 0
        if len(y) >= 400 and 0 < y[~held].sum() < (~held).sum():
            strong, w, bias = self._fit([r for r, h in zip(rows, held) if not h], shapes[~held], y[~held])
            z = np.array([bias + w[r[strong[r]]].sum() + w[r[~strong[r]]].sum() / np.sqrt(max(np.count_nonzero(w[r]), 1)) for r, h in zip(rows, held) if h])
            t = y[held] > 0
            cuts = np.unique(np.concatenate([[0.0], z[t] - 1e-6, z[t] + 1e-6]))
            shift = -max((int(((z >= c) == t).sum()), -abs(c), c) for c in cuts)[2]
        strong, w, bias = self._fit(rows, shapes, y)
        self.strong = {self.names[i] for i in np.flatnonzero(strong)}
        self.weights = {self.names[i]: float(w[i]) for i in np.flatnonzero(w)}
        self.voters = sorted(self.strong)
        self.bias = bias + float(np.clip(shift, -3, 3))
        del self.names
        return self

    def _index(self, texts: list[str]) -> list[np.ndarray]:
        """Sorted term numbers of each text; ``names`` holds the terms that enough texts have, and the seeds."""
        number: dict[str, int] = {}
        of_word: dict[str, tuple[int, ...]] = {}
        rows = []
        for t in texts:
            found: set[int] = set()
            for w in set(WORD(t.lower())):
                hit = of_word.get(w)
                if hit is None:
                    hit = of_word[w] = tuple(number.setdefault(v, len(number)) for v in word_terms(w))
                found.update(hit)
            rows.append(np.fromiter(found, np.int32, len(found)))
        del of_word
        count = np.bincount(np.concatenate(rows), minlength=len(number))
        seeds = {"w:" + w for w in SEEDS}
        self.names = sorted(v for v, i in number.items() if count[i] >= self.min_docs or v in seeds)
        place = np.full(len(number), -1, np.int32)
        place[[number[v] for v in self.names]] = np.arange(len(self.names))
        moved = (place[r] for r in rows)
        return [np.sort(r[r >= 0]) for r in moved]

    def _fit(self, rows: list[np.ndarray], shapes: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
        """(which terms vote, weight of each term, bias)"""
        flat = np.concatenate(rows)
        size = np.array([len(r) for r in rows])
        owner = np.repeat(np.arange(len(rows), dtype=np.int32), size)
        all_ = np.bincount(flat, minlength=len(self.names))
        hit = np.bincount(flat[np.repeat(y > 0, size)], minlength=len(self.names))
        toxic, clean = self._choose_voters(hit, all_, y.mean())
        column = np.full(len(self.names), -1, np.int16)
        column[toxic] = np.arange(len(toxic))
        column[clean] = len(toxic) + np.arange(len(clean))
        votes = np.zeros((len(rows), len(toxic) + len(clean) + shapes.shape[1] + 1))
        for i, r in enumerate(rows):
            at = column[r]
            votes[i, at[at >= 0]] = 1
        votes[:, -1 - shapes.shape[1]:] = np.column_stack([shapes, y])
        strong = np.zeros(len(self.names), bool)
        strong[toxic] = True
        soft = self._label_model(votes, y)
        del votes
        w, bias = self._train(flat, owner, strong, soft)
        return strong, w, bias

    def _choose_voters(self, hit: np.ndarray, n: np.ndarray, prior: float) -> tuple[np.ndarray, np.ndarray]:
        """Voters for toxic: terms whose presence speaks for the label by a lower confidence bound of their
        precision, and the seeds.  Voters for clean: terms under whose presence the label is rarer than
        usual by an upper bound."""
        p = (hit + 1) / (n + 2)
        low = p - 1.64 * np.sqrt(p * (1 - p) / (n + 2))
        good = np.flatnonzero((hit >= self.min_docs) & (low > max(2 * prior, 0.3)))
        best = good[np.argsort(-low[good] * np.log1p(hit[good]), kind="stable")][:self.max_voters]
        seeds = {"w:" + s for s in SEEDS}
        own = np.array([i for i, v in enumerate(self.names) if v in seeds and n[i] and low[i] > prior], int)
        toxic = np.unique(np.concatenate([own, best]))
        high = p + 1.64 * np.sqrt(p * (1 - p) / (n + 2))
        calm = np.setdiff1d(np.flatnonzero(high < prior / 2), toxic)
        calm = calm[np.argsort(high[calm], kind="stable")][:self.max_voters // 4]
        return toxic, np.sort(calm)

    def _label_model(self, votes: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Posterior labels from all votes, the label's among them (last column).

        Expectation-maximisation over the class prior, each voter's firing rate in either class, and the
        voters' dependence: the correlation of what the class does not explain of two voters' votes.  A
        voter's evidence is divided by one plus its positive dependences on all others.
        """
        n, m = votes.shape
        share = np.ones(m)
        share[:-1] /= np.maximum(1, votes[:, :-1].sum(1).mean())  # before dependences are known: as if all that fire together were one
        post = 0.1 + 0.8 * y
        for step in range(self.rounds):
            prior = np.clip(post.mean(), 1e-3, 0.999)
            a = (votes.T @ post + 0.5) / (post.sum() + 1)
            b = (votes.T @ (1 - post) + 0.05) / ((1 - post).sum() + 0.1)
            if step % 8 == 2:
                rest = np.outer(post, b - a)
                rest += votes
                rest -= b
                sd = np.sqrt(np.einsum("ij,ij->j", rest, rest) / n) + 1e-9
                tie = np.clip((rest.T @ rest) / n / np.outer(sd, sd), 0, 1)
                tie[tie < 0.1] = 0
                np.fill_diagonal(tie, 0)
                share = 1 / (1 + tie.sum(1))
            fired = np.log(a / b) * share
            quiet = np.log((1 - a) / (1 - b)) * share
            logit = np.log(prior / (1 - prior)) + votes @ (fired - quiet) + quiet.sum()
            new = 1 / (1 + np.exp(-np.clip(logit, -30, 30)))
            done = np.abs(new - post).max() < 1e-4 and step > 10
            post = new
            if done:
                break
        return post

    def _train(self, flat: np.ndarray, owner: np.ndarray, strong: np.ndarray, soft: np.ndarray) -> tuple[np.ndarray, float]:
        """Logistic regression on presence of terms; voters weigh in whole, other terms by the root of their number."""
        n, m = len(soft), len(strong)
        size = np.maximum(np.bincount(owner, minlength=n), 1)
        weight = 1 / np.sqrt(size)
        voting = strong[flat]
        vf, vo, of, oo = flat[voting], owner[voting], flat[~voting], owner[~voting]
        del voting
        texts, first = _begins(np.bincount(oo, minlength=n))  # rows lie together
        present, begin = _begins(np.bincount(of, minlength=m))
        by_term = oo[np.argsort(of, kind="stable")]
        del oo
        w, b, gw, gb = np.zeros(m), -2.0, np.full(m, 1e-6), 1e-6
        for _ in range(EPOCHS):
            z = 3.0 * np.bincount(vo, w[vf], n) + b
            z[texts] += weight[texts] * _slice_sums(w, of, first)
            err = 1 / (1 + np.exp(-z)) - soft
            g = 3.0 * np.bincount(vf, err[vo], m)
            g[present] += _slice_sums(err * weight, by_term, begin)
            g = g / n + 1e-5 * w
            gw += g * g
            gb += err.mean() ** 2
            w -= 0.5 * g / np.sqrt(gw)
            b -= 0.5 * err.mean() / np.sqrt(gb)
        return np.where(np.abs(w) > 1e-3, w * np.where(strong, 3.0, 1.0), 0.0), float(b)

    def score(self, text: str) -> float:
        return self.score_terms(terms(text))

    def score_terms(self, found) -> float:
        return float(1 / (1 + np.exp(-min(max(self.logit(found), -30), 30))))

    def logit(self, found) -> float:
        """Sums are exact, so the order of the terms does not matter."""
        known = [v for v in found if v in self.weights]
        whole = math.fsum(self.weights[v] for v in known if v in self.strong)
        rest = math.fsum(self.weights[v] for v in known if v not in self.strong)
        return self.bias + whole + rest / math.sqrt(max(len(known), 1))


def training_rows(docs: DataFrame, labels: DataFrame, max_train: int = MAX_TRAIN, max_bytes: int = MAX_BYTES) -> DataFrame:
    """(h, doc_id, m, text, y): different labelled rows outside the held-out fold, the first in
    the order of (h, doc_id, m) that stay within both bounds."""
    lab = labels.where(labels["toxic"].isNotNull() & labels["doc_id"].isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("y"))
    lab = lab.where(F.crc32(F.col("doc_id").cast("string")) % FOLDS != 0)
    asked = F.broadcast(lab.withColumn("h", F.xxhash64("doc_id")).orderBy("h", "doc_id").limit(max_train))
    t = F.coalesce(docs["text"], F.lit(""))
    rows = docs.select(docs["doc_id"].alias("doc_id"), t.alias("text")).join(asked, "doc_id")
    named = rows.select("h", "doc_id", F.md5("text").alias("m"), F.octet_length("text").alias("n"), "y")
    first = named.dropDuplicates(["doc_id", "m"]).orderBy("h", "doc_id", "m").limit(max_train)
    order = Window.partitionBy(F.lit(0)).orderBy("h", "doc_id", "m")  # max_train rows at most
    chosen = first.withColumn("sum", F.sum("n").over(order)).where(F.col("sum") <= max_bytes).select("h", "doc_id", "m", "y")
    held = rows.select("doc_id", F.md5("text").alias("m"), "text").join(F.broadcast(chosen), ["doc_id", "m"])
    return held.groupBy("h", "doc_id", "m").agg(F.first("text").alias("text"), F.first("y").alias("y"))


def fit(docs: DataFrame, labels: DataFrame, max_train: int = MAX_TRAIN, max_bytes: int = MAX_BYTES) -> Model:
    """Fit on labelled rows outside the held-out fold; the bounds say how much reaches the driver."""
    got = training_rows(docs, labels, max_train, max_bytes).toArrow().sort_by([("h", "ascending"), ("doc_id", "ascending"), ("m", "ascending")])
    texts, labels_, keys = (got[c].to_pylist() for c in ("text", "y", "h"))
    del got
    return Model().fit(texts, labels_, keys)


def score_documents(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @trimmed
    def run(batches):
        m = shared.value
        cache: dict[str, tuple] = {}
        keep = m.weights
        for ids, texts in _slices(batches):
            scores = []
            for t in texts:
                found = set()
                for w in set(WORD(t.lower())):
                    hit = cache.get(w)
                    if hit is None:
                        hit = cache[w] = tuple(v for v in word_terms(w) if v in keep)
                        if len(cache) > 500_000:
                            cache.clear()
                    if hit:
                        found.update(hit)
                scores.append(m.score_terms(found))
            s = np.array(scores, float)
            yield pa.RecordBatch.from_arrays([ids, pa.array(s), pa.array((s >= 0.5).astype(np.int32))], ["doc_id", "score", "predicted"])

    kind = dict(docs.select(docs["doc_id"]).dtypes)["doc_id"]
    scored = docs.select(docs["doc_id"], docs["text"]).mapInArrow(run, f"doc_id {kind}, score double, predicted int")
    out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % FOLDS == 0, F.lit(False))
    return scored.select("doc_id", out.alias("held_out"), "score", "predicted")
