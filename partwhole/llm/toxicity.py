"""Toxicity by a subsequence string kernel, Nystroem landmarks and a linear SVM.

The kernel of two words compares all three-character subsequences, each weighted
by how little it is stretched, so gaps and inserted characters cost some
similarity but not the match. With landmarks L and a linear SVM w on the
Nystroem features, the decision of a word x is ``k(x, L) K^-1/2 w``. That sum
over landmarks is one table over subsequences, so a word is scored by a lookup
per subsequence however many landmarks there are.

Labels mark documents, insults are words: training alternates between choosing
the most toxic word of every sentence of a toxic document and refitting (a
multiple-instance SVM). A document's score is a logistic function of its highest
word decisions.
"""

from __future__ import annotations

import heapq
import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import id_text

SYMBOLS, SPAN, DECAY = 64, 7, 0.5
KEEP = 250_000  # remembered word decisions in a worker
SLICE = 256  # documents whose words are held at once
LONG = 64  # longer words are learnt and scored by parts of this length that overlap by half
INNER = re.compile(r"[\W_]+")
TOP = 3


def symbol(c: str) -> int:
    """a-z are 1 to 26, digits 27 to 36, other letters share 37 to 63; 0 marks the start of a word."""
    if "a" <= c <= "z":
        return ord(c) - 96
    if "0" <= c <= "9":
        return ord(c) - 21
    return 37 + ord(c) % 27


def words_of(sentence: str) -> list[str]:
    """Lower-case words without marks inside; three or more single characters in a row also make a word."""
    words, run = [], []
    for token in sentence.lower().split():
        if not token.isalnum():
            token = INNER.sub("", token)
        if len(token) == 1:
            run.append(token)
            continue
        if run:
            if len(run) > 2:
                words.append("".join(run))
            run = []
        if token:
            words.append(token)
    if len(run) > 2:
        words.append("".join(run))
    return words


def parts(word: str) -> list[str]:
    """A word of up to LONG characters, or parts of a longer one; whatever is up to half as long is whole in one of them."""
    if len(word) <= LONG:
        return [word]
    return [word[a : a + LONG] for a in range(0, len(word) - LONG, LONG // 2)] + [word[-LONG:]]


_PLACES: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def places(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Index triples i < j < k < n with k - i < SPAN, and their weights."""
    if n not in _PLACES:
        t = np.array([(i, j, k) for i in range(n) for j in range(i + 1, n) for k in range(j + 1, min(n, i + SPAN))], np.int64).reshape(-1, 3)
        _PLACES[n] = t, DECAY ** (t[:, 2] - t[:, 0] - 2).astype(np.float32)
    return _PLACES[n]


def coded(words: list[str]) -> np.ndarray:
    """Equal-length words as subsequence codes, one row each."""
    n = len(words[0]) + 1
    s = np.zeros((len(words), n), np.int32)
    for i, w in enumerate(words):
        s[i, 1:] = [symbol(c) for c in w]
    t, _ = places(n)
    return (s[:, t[:, 0]] * SYMBOLS + s[:, t[:, 1]]) * SYMBOLS + s[:, t[:, 2]]


def norms(codes: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """Square roots of k(x, x): weights of equal subsequences add up before they are squared."""
    order = np.argsort(codes, axis=1)
    c, w = np.take_along_axis(codes, order, 1), weights[order]
    total = np.cumsum(w, axis=1, dtype=np.float64)
    last = np.ones(c.shape, bool)
    last[:, :-1] = c[:, 1:] != c[:, :-1]
    reached = np.maximum.accumulate(np.where(last, total, 0), axis=1)  # weights are positive, so totals grow
    total[:, 1:] -= reached[:, :-1]
    return np.sqrt(np.maximum((np.where(last, total, 0) ** 2).sum(1), 1e-18))


def sparse(words: list[str]) -> list[tuple[np.ndarray, np.ndarray]]:
    """Normalised feature vector of each word of up to LONG characters: codes and weights."""
    out: list = [None] * len(words)
    for i, w in enumerate(words):
        if len(w) < 2:
            out[i] = np.empty(0, np.int64), np.empty(0, np.float32)
            continue
        codes, back = np.unique(coded([w])[0], return_inverse=True)
        v = np.bincount(back, places(len(w) + 1)[1])
        out[i] = codes, (v / np.linalg.norm(v)).astype(np.float32)
    return out


def kernel(a: list[str], b: list[str]) -> np.ndarray:
    """Normalised kernel of all words of ``a`` with all of ``b``."""
    left, right = sparse(a), sparse(b)
    codes, values = (np.concatenate([x[k] for x in left]) for k in (0, 1))
    at = np.repeat(np.arange(len(a)), [len(x[0]) for x in left])
    out, table = np.zeros((len(a), len(b)), np.float32), np.zeros(SYMBOLS**3, np.float32)
    for j, (c, v) in enumerate(right):
        table[c] = v
        out[:, j] = np.bincount(at, table[codes] * values, len(a))
        table[c] = 0
    return out


@dataclass
class Model:
    table: np.ndarray  # decision per subsequence
    bias: float
    weights: np.ndarray  # logistic over TOP decisions, then the constant
    cut: float = 0.5  # the decision from which on a word counts
    known: dict = field(default_factory=dict)  # decisions of words a worker has met

    def decide(self, words: list[str]) -> np.ndarray:
        """Decision of each word; words under two characters get the bias."""
        out = np.full(len(words), self.bias)
        groups: dict[int, list[tuple[int, str]]] = {}
        for i, w in enumerate(words):
            if len(w) > LONG:
                out[i] = self.decide(parts(w)).max()
            elif len(w) > 1:
                groups.setdefault(len(w), []).append((i, w))
        for n, held in groups.items():
            t, weight = places(n + 1)
            step = max(1, 400_000 // max(1, len(t)))
            for a in range(0, len(held), step):
                codes = coded([w for _, w in held[a : a + step]])
                out[[i for i, _ in held[a : a + step]]] = self.table[codes] @ weight / norms(codes, weight) + self.bias
        return out

    def top(self, decisions: list[float]) -> list[float]:
        """The highest decisions, squashed so that any clear insult counts in full."""
        best = [1 / (1 + math.exp(min(30.0, -3 * (d - self.cut)))) for d in heapq.nlargest(TOP, decisions)]
        return best + [0.0] * (TOP - len(best))

    def rate(self, texts: list[str | None]) -> np.ndarray:
        """Scores of texts; decisions of words stay with the worker."""
        bags = [set(words_of(t or "")) for t in texts]
        if len(self.known) > KEEP:
            self.known.clear()
        new = list(set().union(*bags).difference(self.known))
        self.known.update(zip(new, self.decide(new).tolist(), strict=True))
        return self.score(np.array([self.top(list(map(self.known.__getitem__, w))) for w in bags]).reshape(-1, TOP))

    def score(self, tops: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(tops @ self.weights[:TOP] + self.weights[TOP], -30, 30)))


def hinge(x: np.ndarray, y: np.ndarray, n: np.ndarray, c: float = 1.0, steps: int = 200) -> tuple[np.ndarray, float]:
    """Linear SVM with squared hinge and weights ``n``, by Newton steps; all negative rows weigh three times all positive ones."""
    x1 = np.hstack([x, np.ones((len(x), 1))])
    n = n * np.where(y > 0, 1 / max(1e-9, n[y > 0].sum()), 3 / max(1e-9, n[y < 0].sum())) * len(x) * c
    w, ridge = np.zeros(x1.shape[1]), np.r_[np.ones(x.shape[1]), 1e-3]
    for _ in range(min(steps, 20)):
        on = y * (x1 @ w) < 1
        xa = x1[on] * n[on, None]
        new = np.linalg.solve(xa.T @ x1[on] + np.diag(ridge), xa.T @ y[on])
        if np.abs(new - w).max() < 1e-6:
            break
        w = new
    return w[:-1], float(w[-1])


def disguised(word: str) -> list[str]:
    """``word`` with one character put in, doubled, left out or starred away, at every inner place."""
    inner = range(1, len(word))
    return [word[:i] + c + word[i:] for i in inner for c in ("x", "o", word[i])] + [word[:i] + word[i + 1 :] for i in inner[:-1] if len(word) > 4]


def fit(rows: list[tuple[str, int]], landmarks: int = 192, rounds: int = 3, negatives: int = 6000) -> Model:
    """Fits on (text, 0 or 1) rows. Without both classes every score is the share of label 1."""
    one: dict[str, str] = {}  # equal words share one string
    bags = [([[one.setdefault(w, w) for word in words_of(s) for w in parts(word)] for s in re.split(r"[.!?\n]+", t or "")], y) for t, y in rows]
    share = float(np.mean([y for _, y in rows])) if rows else 0.0
    flat = np.zeros(TOP + 1)
    flat[TOP] = np.log((share + 1e-3) / (1 - share + 1e-3))
    seen = [Counter(), Counter()]
    for sentences, y in bags:
        seen[y].update({w for s in sentences for w in s if len(w) > 1})
    n = [max(1, sum(y == k for _, y in bags)) for k in (0, 1)]
    if not seen[0] or not seen[1]:
        return Model(np.zeros(SYMBOLS**3, np.float32), 0.0, flat)

    def telling(w: str) -> float:
        """Likelihood ratio of the counts of documents with ``w``: how sure it is that labels depend on it."""
        k, m = [seen[y][w] for y in (0, 1)], sum(n)
        total = sum(k)
        cells = [(k[y], total * n[y] / m) for y in (0, 1)] + [(n[y] - k[y], (m - total) * n[y] / m) for y in (0, 1)]
        return 2 * sum(o * math.log(o / e) for o, e in cells if o > 0 and e > 0)

    odds = lambda w: np.log((seen[1][w] + 0.5) / n[1]) - np.log((seen[0][w] + 0.5) / n[0])
    ranked = sorted(seen[1], key=lambda w: (-odds(w) * np.sqrt(seen[1][w]), w))
    sure = {w for w in ranked if odds(w) > 1 and telling(w) > 25}
    toxic = [w for w in ranked if w in sure][: landmarks * 4] or ranked[:8]
    rng = np.random.default_rng(7)
    clean = sorted(w for w in seen[0] if odds(w) < 0)
    clean = [clean[i] for i in rng.permutation(len(clean))[:negatives]]
    chosen = toxic[: landmarks // 2] + clean[: landmarks - min(len(toxic), landmarks // 2)]
    inner = kernel(chosen, chosen).astype(float)
    value, vector = np.linalg.eigh(inner)
    whiten = (vector / np.sqrt(np.maximum(value, 1e-3))) @ vector.T
    basis = sparse(chosen)

    def model(words: list[str], y: np.ndarray, count: np.ndarray) -> Model:
        w, b = hinge(kernel(words, chosen) @ whiten, y, count)
        table = np.zeros(SYMBOLS**3, np.float32)
        for (c, v), a in zip(basis, whiten @ w, strict=True):
            table[c] += np.float32(a) * v
        return Model(table, b, flat)

    worst = [w for w in ranked if w in sure and len(w) > 3][:32]
    hidden = sorted({v for w in worst for v in disguised(w)} - set(seen[0]))
    every = sorted(seen[0].keys() | seen[1].keys())
    for _ in range(rounds):
        words = toxic + hidden + clean
        y = np.r_[np.ones(len(toxic) + len(hidden)), -np.ones(len(clean))]
        now = model(words, y, np.array([max(1.0, np.sqrt(seen[int(k > 0)][w])) for w, k in zip(words, y, strict=True)]))
        mark = dict(zip(every, now.decide(every), strict=True))
        witness = Counter()
        for sentences, y1 in bags:
            if y1:
                for s in sentences:
                    if s and mark[best := max(s, key=lambda w: (mark.get(w, -9), w))] > 0 and (best in sure or mark[best] > 0.8 and odds(best) > 1):
                        witness[best] += 1
        hard = [w for w in sorted(seen[0], key=lambda w: (-mark[w], w)) if odds(w) < 0.5][: negatives // 3]
        toxic = [w for w, _ in witness.most_common(landmarks * 4)] or toxic
        clean = sorted({*clean[: negatives - len(hard)], *hard} - set(toxic) - set(hidden))
    highest = np.array([max((mark[w] for s in b for w in s if w in mark), default=now.bias) for b, _ in bags])
    truth = np.array([y for _, y in bags])
    grid = np.linspace(*np.quantile(highest, [0.02, 0.98]), 200)
    wrong = np.array([(truth != (highest >= g)).sum() for g in grid])
    now.cut = float(grid[wrong <= wrong.min() + 0.004 * len(bags)].mean())
    tops = np.array([now.top([mark[w] for w in {w for s in b for w in s} if w in mark]) for b, _ in bags])
    x, y = np.hstack([tops, np.ones((len(tops), 1))]), np.array([y for _, y in bags], float)
    w = np.zeros(TOP + 1)
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        w -= np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 0.1 * np.eye(TOP + 1), x.T @ (p - y) + 0.1 * w)
    now.weights = w
    return now


def train(docs: DataFrame, labels: DataFrame, most: int = 3000, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> Model:
    """Fits on at most ``most`` labelled documents of each class, the first by a hash of their ids.

    Only rows with ``crc32(id as text) % 5 <> 0`` count; null labels, null ids and
    ids without a document are left out, an id labelled twice takes its highest label.
    """
    key = F.col(id_col).cast("long")
    open_ = labels.select(key.alias("k"), F.col(label_col).cast("int").alias("y")).where("k IS NOT NULL AND y IN (0, 1) AND crc32(CAST(CAST(k AS string) AS binary)) % 5 <> 0")
    once = open_.groupBy("k").agg(F.max("y").alias("y"))
    picked = [once.where(f"y = {y}").orderBy(F.xxhash64("k"), "k").limit(most) for y in (0, 1)]
    few = F.broadcast(picked[0].unionByName(picked[1]))  # 2 * most rows at the most
    t = id_text(docs, id_col, text_col)
    rows = t.join(few, t.doc_id == few.k).select("doc_id", "text", "y")
    nth = F.row_number().over(Window.partitionBy("doc_id").orderBy("text"))
    rows = rows.withColumn("nth", nth).where("nth = 1").select("doc_id", "text", "y").toPandas().sort_values("doc_id")
    return fit(list(zip(rows.text, rows.y, strict=True)))


def sliced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for i in range(0, len(b), SLICE):
            yield b.slice(i, SLICE)


def scores(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, held_out, score, predicted`` per input row; a null id is not held out, a null text is empty."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # a fixed-size table

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(shared.value.rate(b.column(1).to_pylist()))], names=["doc_id", "score"])

    out = id_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, score double")
    held = F.coalesce(F.expr("crc32(CAST(CAST(doc_id AS string) AS binary)) % 5 = 0"), F.lit(False))
    return out.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def without_toxic(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """``docs`` without the rows that score 0.5 or more, in one pass and without a shuffle; all columns stay as they are."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            yield b.filter(pa.array(shared.value.rate(b.column(at).to_pylist()) < 0.5))

    return docs.mapInArrow(run, docs.schema)
