"""Operator 7: toxicity by a subsequence string-kernel support vector machine with Nystrom landmarks.

Kernel of words: the three-letter subsequences they share, each occurrence weighted by DECAY for every skipped place, over
at most SPAN places, normalised; a mark before the first letter takes part, so that stems at a word's start have
subsequences of their own. Characters that are no letters are places that nothing matches, so "i-d-i-o-t", "idi0t" and
"iddiot" stay close to "idiot"; a run of single characters between white space is one word. Kernel of texts: the mean of
that of their words, so a machine over texts is one decision a word, averaged.

Training: a bounded sample of labelled rows (at most SAMPLE texts of each label, of at most LONGEST bytes, by least id
digest). Every word of every labelled text is a row of the squared-hinge machine, with its text's label and share of the
text; a word of both kinds of texts is a row of each. The Nystrom map to landmark words folds back into one weight a
subsequence, so that words are scored by table look-ups. Deformed copies of the weightiest toxic words join in a second
round. What texts make of their words (the strongest one, their sum, their share) is weighted by a logistic fit on texts
that the machine has not seen.

Null and empty texts have no words and get the score of a harmless text. Without labels of both kinds every score is 0.
Repeated rows get a row each; rows with null ids are never learnt from and count as not held out.
"""

from __future__ import annotations

import math
import pickle
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_mapped, blocks, table

DECAY, SPAN = 0.5, 7
#: Letters are 1 to 62, the mark before a word 63, other characters 0; longer words are cut into overlapping windows.
CODES, WIDE = 64, 24
MARK = CODES - 1
#: Labelled rows of each label that are learnt from, and their most bytes.
SAMPLE, LONGEST = 2000, 8_000
LANDMARKS, MEMORY = 330, 200_000
#: Words whose features are held at once.
BLOCK = 2_000
#: Decisions of words count from the floor up to a most.
FLOOR, MOST = 0.25, 1.25
#: Share of the texts up to which a word tells near copies apart.
SELDOM = 0.05
THRESHOLD = 0.7
#: Cost of a text's errors against the machine's norm, of the rarer label; words with deformed copies.
STRENGTH, DEFORMED = 16.0, 120

_STEPS = [(a, b, DECAY ** (a + b - 2)) for a in range(1, SPAN) for b in range(1, SPAN - a)]
_APART = re.compile(r"(?<!\S)\S(?:\s\S){2,}(?!\S)")


class _Codes(dict):
    def __missing__(self, point: int) -> int:
        c = chr(point)
        self[point] = (1 + point - 97 if "a" <= c <= "z" else 27 + point % 36) if c.isalpha() else 0
        return self[point]


_codes = _Codes()


def matrix(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Letter codes of the words' windows, the first of them marked, and which word each window belongs to."""
    cut, owner = [], []
    for n, w in enumerate(words):
        for at in range(0, max(1, len(w) + 1 - WIDE // 2), WIDE // 2) if len(w) >= WIDE else (0,):
            cut.append([MARK, *w[: WIDE - 1]] if at == 0 else w[at - 1 : at - 1 + WIDE])
            owner.append(n)
    out = np.zeros((len(cut), WIDE + SPAN), np.int32)
    for n, w in enumerate(cut):
        out[n, : len(w)] = [c if c == MARK else _codes[ord(c)] for c in w]
    return out, np.array(owner, np.int64)


def _triples(m: np.ndarray) -> Iterator[tuple[np.ndarray, float]]:
    """Subsequence codes (0 where a place is no letter) and their weight, for each pair of steps."""
    for a, b, weight in _STEPS:
        x, y, z = m[:, :WIDE], m[:, a : WIDE + a], m[:, a + b : WIDE + a + b]
        yield np.where((x > 0) & (y > 0) & (z > 0), (x * CODES + y) * CODES + z, 0), weight


def features(m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per window: its subsequences, each once (0 pads), and their summed weights."""
    codes, weights = zip(*((c, np.full(c.shape, w)) for c, w in _triples(m)), strict=True)
    c, w = np.concatenate(codes, 1), np.concatenate(weights, 1)
    order = np.argsort(c, axis=1, kind="stable")
    c, w = np.take_along_axis(c, order, 1), np.take_along_axis(w, order, 1)
    w[c == 0] = 0
    total = np.cumsum(w, 1)
    last = np.ones_like(c, bool)
    last[:, :-1] = c[:, 1:] != c[:, :-1]
    # a run's weight is the running total at its end less that at the run's before it
    at_end = np.where(last, total, 0)
    before = np.maximum.accumulate(at_end, 1)
    before = np.concatenate([np.zeros((len(c), 1)), before[:, :-1]], 1)
    return np.where(last, c, 0), np.where(last & (c > 0), total - before, 0)


def norms(m: np.ndarray) -> np.ndarray:
    return np.sqrt((features(m)[1] ** 2).sum(1))


def dots(m: np.ndarray, weight: np.ndarray) -> np.ndarray:
    return sum(weight[c].sum(1) * w for c, w in _triples(m))


def least_norms(m: np.ndarray) -> np.ndarray:
    """A lower bound of ``norms``: subsequences that occur twice are not added up."""
    return np.sqrt(sum((c > 0).sum(1) * w * w for c, w in _triples(m)))


class Machine:
    """Folded weights: decision of a word = its features' dot product over its norm, plus the bias."""

    def __init__(self, weight: np.ndarray, bias: float, mix: np.ndarray | None = None, slope: float = 1.0, shift: float = 0.0):
        self.weight, self.bias, self.mix, self.slope, self.shift = weight, bias, mix, slope, shift

    def decisions(self, words: list[str]) -> np.ndarray:
        out = np.full(len(words), FLOOR)
        for at in range(0, len(words), BLOCK):
            m, owner = matrix(words[at : at + BLOCK])
            d, low = dots(m, self.weight), least_norms(m)
            near = np.flatnonzero((low > 0) & (d > (FLOOR - self.bias) * low))
            if self.bias > FLOOR:  # then a negative product over the true norm may still be above the floor
                near = np.flatnonzero(low > 0)
            if len(near):
                value = d[near] / norms(m[near]) + self.bias
                np.maximum.at(out, at + owner[near], value)
        return out

    def probability(self, views: np.ndarray) -> np.ndarray:
        """Of texts, from what ``view`` makes of their words' decisions."""
        return 1 / (1 + np.exp(-np.clip(self.slope * (views @ self.mix) + self.shift, -30, 30)))


def view(decisions: np.ndarray) -> tuple[float, float, float]:
    """Of a text: its strongest word, and the sum and the share of its words' squared excess over the floor."""
    if not len(decisions):
        return 0.0, 0.0, 0.0
    over = np.clip(decisions, FLOOR, MOST) - FLOOR
    total = float((over**2).sum())
    return float(over.max()), math.log1p(total), math.log1p(100 * total / (len(decisions) + 40))


def words_of(text: str) -> list[str]:
    """Words of a text as often as they occur, with those whose letters stand apart."""
    low = text.lower()
    return low.split() + ["".join(m.group().split()) for m in _APART.finditer(low)]


def _svm(z: np.ndarray, up: np.ndarray, down: np.ndarray) -> tuple[np.ndarray, float]:
    """Squared-hinge linear machine over rows that cost ``up`` as toxic and ``down`` as clean, by Newton steps in blocks."""
    size = z.shape[1] + 1
    ridge = np.r_[np.ones(size - 1), 1e-3]
    blocks = range(0, len(z), 8192)
    part = lambda a: (np.c_[z[a : a + 8192], np.ones(len(z[a : a + 8192]), z.dtype)], up[a : a + 8192], down[a : a + 8192])
    value = lambda w: (ridge * w * w).sum() / 2 + sum(float((u * np.maximum(0, 1 - (f := x @ w)) ** 2 + d * np.maximum(0, 1 + f) ** 2).sum()) for x, u, d in map(part, blocks))
    w = np.zeros(size)
    now = value(w)
    for _ in range(25):
        grad, bent = ridge * w, np.diag(ridge)
        for x, u, d in map(part, blocks):
            f = x @ w
            grad = grad - 2 * x.T @ (u * np.maximum(0, 1 - f) - d * np.maximum(0, 1 + f))
            half = x * np.sqrt(u * (f < 1) + d * (f > -1)).astype(x.dtype)[:, None]
            bent = bent + 2 * (half.T @ half).astype(float)
        move, step = np.linalg.solve(bent, grad), 1.0
        while step > 1e-6 and (after := value(w - step * move)) > now - 1e-4 * step * (grad @ move):
            step /= 2
        w, gain, now = w - step * move, now - after, after
        if gain < 1e-6 * abs(now):
            break
    return w[:-1], float(w[-1])


def _dense(m: np.ndarray, index: np.ndarray, size: int) -> np.ndarray:
    """Normalised features of the windows, over the columns that ``index`` names; column 0 collects the others."""
    c, w = features(m)
    out = np.zeros((len(m), size), np.float32)
    np.add.at(out, (np.arange(len(m))[:, None], index[c]), w / np.maximum(np.sqrt((w**2).sum(1, keepdims=True)), 1e-9))
    out[:, 0] = 0
    return out


class Nystrom:
    """The map of words to their kernel values with landmarks, whitened."""

    def __init__(self, landmarks: list[str]):
        m = matrix(landmarks)[0]
        used = np.unique(features(m)[0])
        used = used[used > 0]
        self.index = np.zeros(CODES**3, np.int32)
        self.index[used] = np.arange(1, len(used) + 1)
        self.tables = _dense(m, self.index, len(used) + 1)
        value, vector = np.linalg.eigh((self.tables @ self.tables.T).astype(float))
        kept = value > 1e-3
        self.project = vector[:, kept] / np.sqrt(value[kept])

    def rows(self, words: list[str]) -> np.ndarray:
        """Of each word, by its first window."""
        out = np.empty((len(words), self.project.shape[1]), np.float32)
        for at in range(0, len(words), 250):
            m, owner = matrix(words[at : at + 250])
            first = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
            out[at : at + 250] = _dense(m[first], self.index, self.tables.shape[1]) @ self.tables.T @ self.project
        return out

    def machine(self, weight: np.ndarray, bias: float) -> Machine:
        return Machine(((self.project @ weight) @ self.tables)[self.index].astype(np.float32), bias)


def disguises(word: str) -> list[str]:
    """Deformed copies: a letter doubled or tripled, a strange letter, a gap, gaps throughout."""
    if not word.isalpha() or len(word) < 4:
        return []
    k = 1 + len(word) // 2
    return [word[:2] + word[1:], word[:k] + 2 * word[k - 1] + word[k:], word[:k] + "x" + word[k:], "y" + word + "y", word[:k] + "*" + word[k:], word[: k - 1] + "0" + word[k:], "-".join(word)]


def _apart(bags: list[tuple[np.ndarray, np.ndarray, bool]], size: int) -> np.ndarray:
    """A weight for each text: near copies, which share the least digest of their seldom words, weigh as one together."""
    held = np.bincount(np.concatenate([b[0] for b in bags]), minlength=size)
    digest = np.random.default_rng(1).random((2, size))
    digest[:, held > max(2, SELDOM * len(bags))] = 2.0
    least = np.array([[d[b[0]].min(initial=2.0) for d in digest] for b in bags])
    out = np.ones(len(bags))
    for column in least.T:
        _, where, n = np.unique(column, return_inverse=True, return_counts=True)
        out = np.minimum(out, np.where(column < 2, 1 / n[where], 1.0))
    return out


def _fitted(chosen: list[int], used: np.ndarray, names: list[str], up: np.ndarray, down: np.ndarray, more: list[tuple[str, float]] = []) -> tuple[np.ndarray, float, Nystrom, np.ndarray]:
    """Weights and bias of the machine over the used words, and over ``more`` toxic ones with their costs."""
    nystrom = Nystrom([names[k] for k in chosen])
    rows = nystrom.rows([*(names[k] for k in used), *(v for v, _ in more)])
    return *_svm(rows, np.r_[up[used], [u for _, u in more]], np.r_[down[used], np.zeros(len(more))]), nystrom, rows


def train(texts: list[str], toxic: list[int]) -> Machine | None:
    """None without texts of both labels."""
    ids: dict[str, int] = {}  # texts are held as arrays of word numbers and their counts

    def bag(text: str, label: int) -> tuple[np.ndarray, np.ndarray, bool]:
        return *np.unique(np.array([ids.setdefault(w, len(ids)) for w in words_of(text)], np.int64), return_counts=True), bool(label)

    bags = [bag(t, y) for t, y in dict(zip(texts, toxic, strict=True)).items()]  # copies count once
    # every fourth text of a label is kept from the machine, for what texts make of their words
    turn, seen, tried = {False: 0, True: 0}, [], []
    for b in bags:
        turn[b[2]] += 1
        (tried if turn[b[2]] % 4 == 0 else seen).append(b)
    if len({b[2] for b in tried}) < 2:
        seen = tried = bags
    if len({b[2] for b in seen}) < 2 or not ids:
        return None
    names, size = list(ids), len(ids)
    weight = _apart(seen, size)
    share, held = np.zeros((2, size)), np.zeros((2, size))  # of clean and of toxic texts
    for (ws, n, y), w in zip(seen, weight, strict=True):
        share[int(y), ws] += w * n / n.sum()
        held[int(y), ws] += w
    total = np.array([weight[[b[2] == y for b in seen]].sum() for y in (False, True)])
    down, up = STRENGTH * total.min() * share / total[:, None]
    spread = held.sum(0) / total.sum()
    differs = (held[1] / total[1] - held[0] / total[0]) / np.sqrt(np.maximum(spread * (1 - spread), 1e-9) * (1 / total).sum())
    lettered = np.array([any(map(str.isalpha, w)) for w in names])
    used = np.flatnonzero(held.sum(0) > 0)
    used = used[lettered[used]]
    if not len(used):
        return None
    # landmarks: words in which the labels differ most, the commonest words, and every so-manieth of the others
    by = lambda x: used[np.argsort(-x[used], kind="stable")]
    part = LANDMARKS // 6
    chosen = list(dict.fromkeys([*by(differs)[: 3 * part], *by(spread)[:part], *used[:: max(1, len(used) // part)][:part]]))
    w, bias, nystrom, rows = _fitted(chosen, used, names, up, down)
    # then also the words of clean texts that are taken for toxic ones, and deformed copies of the weightiest toxic words
    value = rows @ w + bias
    mistaken = used[np.argsort(-(value + 1) * (down > up)[used], kind="stable")[:part]]
    strong = [k for k in np.argsort(-up[used] * np.maximum(value, 0), kind="stable")[:DEFORMED] if value[k] > 0.5]
    deformed = [(v, up[used[k]]) for k in strong for v in disguises(names[used[k]]) if v not in ids]
    del rows  # as large as those to come
    w, bias, nystrom, _ = _fitted(list(dict.fromkeys([*chosen, *mistaken])), used, names, up, down, deformed)
    machine = nystrom.machine(w, bias)
    value = machine.decisions(names)
    views = np.array([view(np.repeat(value[ws], n)) for ws, n, _ in tried])
    return _calibrated(machine, views, np.array([b[2] for b in tried]))


def _logistic(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Weights of the columns of ``x``, none of them negative, and a constant; smoothed targets, balanced labels."""
    t = np.where(y, (y.sum() + 1) / (y.sum() + 2), 1 / ((~y).sum() + 2))
    cost = np.where(y, 0.5 / max(1, y.sum()), 0.5 / max(1, (~y).sum()))
    used, ridge = list(range(x.shape[1])), 1e-4
    while True:
        rows = np.c_[x[:, used], np.ones(len(x))]
        w = np.zeros(len(used) + 1)
        for _ in range(100):
            p = 1 / (1 + np.exp(-np.clip(rows @ w, -30, 30)))
            bent = (rows * (cost * p * (1 - p))[:, None]).T @ rows + (ridge + 1e-9) * np.eye(len(w))
            move = np.linalg.solve(bent, rows.T @ (cost * (p - t)) + ridge * w)
            w = w - move * min(1, 5 / max(1e-9, np.abs(move).max()))
        if (w[:-1] >= 0).all():
            break
        del used[int(w[:-1].argmin())]
    out = np.zeros(x.shape[1] + 1)
    out[used], out[-1] = w[:-1], w[-1]
    return out


def _calibrated(machine: Machine, views: np.ndarray, y: np.ndarray) -> Machine:
    """The logistic mix of the views; the threshold is the cut with the fewest errors, midway in its gap."""
    mix = _logistic(views, y)[:-1]
    if not mix.any():
        mix = np.array([1.0, 0.0, 0.0])
    x = views @ mix
    order = np.argsort(x, kind="stable")
    xs, right = x[order], np.cumsum(~y[order]) - np.cumsum(y[order])
    ends = np.flatnonzero(np.r_[xs[1:] != xs[:-1], True])  # a cut lies between different decisions
    at = int(ends[np.argmax(right[ends])])
    upper = xs[np.searchsorted(xs, xs[at], "right")] if xs[at] < xs[-1] else xs[at] + 1
    cut = max((xs[at] + upper) / 2, 1e-6)  # a text without any word above the floor is harmless
    return Machine(machine.weight, machine.bias, mix, 1.0, math.log(THRESHOLD / (1 - THRESHOLD)) - float(cut))


def remainder(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string")) % 3


def learn(docs: DataFrame, labels: DataFrame) -> Machine | None:
    """The machine from the rows that may be learnt from: crc32 of the id as text, modulo 3, is not 1.

    The sample is bounded, so one task holds it and trains; only the machine comes to the driver.
    """
    known = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & (remainder(F.col("doc_id")) != 1)).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    short = docs.where(F.coalesce(F.octet_length("text"), F.lit(0)) <= LONGEST)
    picked = [known.where(c).orderBy(F.xxhash64("doc_id"), "doc_id").limit(SAMPLE) for c in ("toxic = 0", "toxic = 1")]
    ids = picked[0].unionByName(picked[1])  # 2 * SAMPLE rows at most
    rows = short.select("doc_id", "text").join(F.broadcast(ids), "doc_id").groupBy("doc_id").agg(F.max("toxic").alias("toxic"), F.first(F.coalesce("text", F.lit(""))).alias("text"))

    def fit(sample: pa.Table) -> pa.Table:
        found = sorted(zip(sample.column("doc_id").to_pylist(), sample.column("text").to_pylist(), sample.column("toxic").to_pylist(), strict=True))
        return pa.table({"machine": pa.array([pickle.dumps(train([r[1] for r in found], [r[2] for r in found]))], pa.binary())})

    made = rows.withColumn("all", F.lit(0)).groupBy("all").applyInArrow(fit, "machine binary").first()
    return pickle.loads(made["machine"]) if made else None


class Scorer:
    """Scores texts in a worker; remembers a bounded number of words."""

    def __init__(self, machine: Machine):
        self.machine, self.known = machine, {}

    def __call__(self, texts: list[str]) -> np.ndarray:
        if self.machine is None:
            return np.zeros(len(texts))
        bags = [words_of(t) for t in texts]
        if len(self.known) > MEMORY:
            self.known.clear()
        fresh = list(set().union(*bags).difference(self.known)) if bags else []
        self.known.update(zip(fresh, self.machine.decisions(fresh).tolist(), strict=True))
        known = self.known.__getitem__
        return self.machine.probability(np.array([view(np.array(list(map(known, b)))) for b in bags]).reshape(-1, 3))


def score(docs: DataFrame, machine: Machine | None, columns: list[str], keep_below: float | None = None) -> DataFrame:
    """The named columns and score; with ``keep_below`` only the rows under it, without the score."""
    spark = docs.sparkSession
    sent = spark.sparkContext.broadcast(machine)
    carried = [c for c in columns if c != "text"]
    schema = docs.select(*carried, "text").schema if "text" in columns else docs.select(*carried).schema
    if keep_below is None:
        schema = schema.add("score", "double")
    names = [f.name for f in schema if f.name != "score" or keep_below is not None]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(sent.value)
        for b in blocks(batches):
            value = scorer([t or "" for t in b.column("text").to_pylist()])
            out = b.select(names)
            if keep_below is None:
                yield pa.RecordBatch.from_arrays([*out.columns, pa.array(value, pa.float64())], [*names, "score"])
            else:
                yield out.filter(pa.array(value < keep_below))

    return arrow_mapped(docs.select(*carried, "text"), run, schema)


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = score(docs, learn(docs, table(spark, sf_dir, "labels")), ["doc_id"])
    return scored.select("doc_id", F.coalesce(remainder(F.col("doc_id")) == 1, F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= THRESHOLD, 1).otherwise(0).alias("predicted"))
