"""Toxicity by a gap-weighted subsequence kernel over words, Nystroem landmarks and a linear support vector machine.

A text is a bag of words, and it is as toxic as its most toxic word. The kernel of two words weighs the character
subsequences of length ORDER that they share, DECAY for every character spanned, so inserted characters and gaps only
lower it. Landmarks turn it into a short feature vector. As labels belong to texts, training alternates: the machine
picks the most toxic word of every toxic text, then is fitted again against the words of clean texts.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rangedraw.session import free_names, leave_room, ship

ORDER, DECAY = 3, np.float32(0.6)
LANDMARKS, PLAIN = 24, 4
#: Seed words that landmarks are chosen from, and the kernel value from which one stands for another.
SEEDS, STANDS_FOR = 200, 0.45
#: Labelled texts that are learnt from, chosen by a hash of their ids; the bound on what training sees.
TRAIN_TEXTS = 3000
NEGATIVES, ROUNDS = 30000, 3
#: Words longer than this are looked at in overlapping stretches of this length.
STRETCH = 16
WORDS_KEPT = 400_000
THRESHOLD = 0.3

_EDGE = ".,;:!?()[]{}\"'`*<>|/\\-_~"
_SINGLES = re.compile(r"(?<!\S)(?:\S[ \t]+){2,}\S(?!\S)")


def segments(text: str | None) -> list[str]:
    """Lower-cased words without edge punctuation; three or more single characters in a row are one word."""
    low = (text or "").lower()
    out = [w.strip(_EDGE) for w in low.split()]
    if _SINGLES.search(low):
        out += ["".join(m.group().split()).strip(_EDGE) for m in _SINGLES.finditer(low)]
    words: list[str] = []
    for w in out:
        if len(w) <= STRETCH:
            if w:
                words.append(w)
        else:
            words += [w[i : i + STRETCH] for i in range(0, len(w) - STRETCH // 2, STRETCH // 2)]
    return words


def _codes(words: list[str], pad: int) -> np.ndarray:
    width = max(map(len, words), default=1)
    out = np.full((len(words), max(1, width)), pad, np.int32)
    for i, w in enumerate(words):
        out[i, : len(w)] = [ord(c) for c in w]
    return out


def self_kernel(s: np.ndarray) -> np.ndarray:
    """Unnormalised kernel of each row of codes (words of one length) with itself, by the kernel's recursion."""
    m = s.shape[-1]
    steps = np.arange(m)
    fade = np.where(steps[:, None] <= steps[None, :], DECAY ** (steps[None, :] - steps[:, None]).clip(0), 0).astype(np.float32)
    held = [np.zeros((len(s), m + 1), np.float32) for _ in range(ORDER)]
    held[0][:] = 1
    total = np.zeros(len(s), np.float32)
    for i in range(m):
        hit = (s[:, i, None] == s).astype(np.float32) * (DECAY * DECAY)
        total += (hit * held[ORDER - 1][:, :-1]).sum(-1)
        fresh = []
        for q in range(1, ORDER):
            new = held[q] * DECAY
            new[:, 1:] += (hit * held[q - 1][:, :-1]) @ fade
            fresh.append(new)
        held[1:] = fresh
    return total


#: Letters that one table tells apart; landmarks with more letters between them are dealt to several tables.
LETTERS = 63


class Triples:
    """The kernel with a set of landmarks, spelt out: one row for each triple of their characters.

    A word's kernel with a landmark is the sum, over the word's subsequences of three characters, of the fade over
    the span times the landmark's own weight of that triple. So any weighted sum of landmarks of one table is one column.
    """

    def __init__(self, landmarks: list[str]):
        self.parts: list[tuple[dict[str, int], np.ndarray, np.ndarray]] = []  # letters' places, table, landmarks' columns
        left = list(range(len(landmarks)))
        while left:
            letters: dict[str, int] = {}
            mine = []
            for i in left:
                more = dict.fromkeys(c for c in landmarks[i] if c not in letters)
                if not mine or len(letters) + len(more) <= LETTERS:
                    mine.append(i)
                    letters |= more
            left = [i for i in left if i not in set(mine)]
            self.parts.append(self._table([landmarks[i] for i in mine], list(letters), np.array(mine)))
        self.columns = len(landmarks)

    @staticmethod
    def _table(words: list[str], letters: list[str], columns: np.ndarray) -> tuple[dict[str, int], np.ndarray, np.ndarray]:
        place, base = {c: i + 1 for i, c in enumerate(letters)}, len(letters) + 1
        table = np.zeros((base**3, len(words)), np.float32)
        for l, word in enumerate(words):
            codes, n = [place[c] for c in word], len(word)
            for i in range(n):
                for j in range(i + 1, n):
                    for k in range(j + 1, n):
                        table[(codes[i] * base + codes[j]) * base + codes[k], l] += DECAY ** (k - i + 1)
            table[:, l] /= np.sqrt(max(float(self_kernel(_codes([word], -1))[0]), 1e-12))
        return place, table, columns

    def folded(self, weights: np.ndarray) -> Triples:
        """The same with one column: the weighted sum of the landmarks."""
        out = object.__new__(Triples)
        out.columns = 1
        out.parts = [(place, np.ascontiguousarray((table @ weights[columns])[:, None].astype(np.float32)), np.zeros(1, int)) for place, table, columns in self.parts]
        return out

    def kernel(self, words: list[str]) -> np.ndarray:
        """(words, columns) of the kernel, normalised by the words' own; words shorter than ORDER have none."""
        out = np.zeros((len(words), self.columns), np.float32)
        by_length: dict[int, list[int]] = {}
        for i, w in enumerate(words):
            by_length.setdefault(len(w), []).append(i)
        for n, rows in by_length.items():
            if n < ORDER:
                continue
            for lo in range(0, len(rows), 8192):
                some = rows[lo : lo + 8192]
                chunk = [words[i] for i in some]
                own = np.sqrt(np.maximum(self_kernel(_codes(chunk, -1)), 1e-12))[:, None]
                for place, table, columns in self.parts:
                    base = len(place) + 1
                    known = np.array([[place.get(c, 0) for c in w] for w in chunk], np.int32)
                    total = np.zeros((len(some), table.shape[1]), np.float32)
                    for i in range(n - 2):
                        for j in range(i + 1, n - 1):
                            pair = (known[:, i] * base + known[:, j]) * base
                            for k in range(j + 1, n):
                                total += table[pair + known[:, k]] * DECAY ** (k - i + 1)
                    out[np.ix_(some, columns)] += total / own
        return out


def _fit_svm(x: np.ndarray, y: np.ndarray, weight: np.ndarray, c: float = 10.0) -> np.ndarray:
    """Squared-hinge linear machine by Newton steps on the rows inside the margin; the last weight is the bias."""
    a = np.hstack((x, np.ones((len(x), 1)))).astype(np.float64)
    w = np.zeros(a.shape[1])
    keep = np.eye(a.shape[1])
    keep[-1, -1] = 1e-6
    for _ in range(30):
        inside = y * (a @ w) < 1
        g = a[inside] * weight[inside, None]
        new = np.linalg.solve(keep + 2 * c * a[inside].T @ g, 2 * c * g.T @ y[inside])
        if np.allclose(new, w, atol=1e-7):
            break
        w = new
    return w


class Model:
    """Landmarks, the Nystroem map folded into one weight for each, and the curve from margin to score."""

    def __init__(self, landmarks: list[str], weights: np.ndarray, bias: float, slope: float, shift: float):
        self.landmarks, self.weights, self.bias, self.slope, self.shift = landmarks, weights, bias, slope, shift
        self.triples = Triples(landmarks).folded(weights)
        self.known: dict[str, float] = {}

    def margins(self, words: list[str]) -> np.ndarray:
        return self.triples.kernel(words)[:, 0] + self.bias if words else np.empty(0)

    def score(self, texts: list[str | None]) -> np.ndarray:
        bags = [set(segments(t)) for t in texts]
        if len(self.known) > WORDS_KEPT:
            self.known.clear()
        new = sorted(set().union(*bags).difference(self.known)) if bags else []
        self.known.update(zip(new, self.margins(new).tolist()))
        top = np.array([max((self.known[w] for w in b), default=self.bias) for b in bags])
        return 1 / (1 + np.exp(-np.clip(self.slope * top + self.shift, -30, 30)))


def train(texts: list[str], labels: list[int]) -> Model:
    bags = [sorted(set(segments(t))) for t in texts]
    y = np.array(labels)
    if not len(y) or y.min() == y.max():
        return Model(["none"], np.zeros(1, np.float32), -1.0 if not y.sum() else 1.0, 1.0, -3.0 if not y.sum() else 3.0)
    bad, good = Counter(), Counter()
    for b, l in zip(bags, labels):
        (bad if l else good).update(w for w in b if len(w) >= ORDER)
    toxic, clean = [i for i in range(len(y)) if y[i]], [i for i in range(len(y)) if not y[i]]
    share = len(clean) / len(toxic)
    odds = lambda w: np.log((bad[w] + 0.1) * share / (good[w] + 0.1)) * min(bad[w], 10) ** 0.5
    seeds = sorted((w for w in bad if bad[w] >= 2 and good[w] * 10 <= bad[w] * share), key=lambda w: (-odds(w), w))[:4000]
    # Landmarks: each next one stands for the most toxic texts that none stands for yet.
    seeds = seeds[:SEEDS]
    alike = Triples(seeds).kernel(seeds) >= STANDS_FOR if seeds else np.zeros((0, 0), bool)
    place = {w: i for i, w in enumerate(seeds)}
    holds = np.zeros((len(toxic), len(seeds)), bool)
    for r, i in enumerate(toxic):
        holds[r, [place[w] for w in bags[i] if w in place]] = True
    reach = (holds.astype(np.float32) @ alike.T.astype(np.float32)) > 0 if seeds else holds
    left, landmarks = np.ones(len(toxic), bool), []
    while len(landmarks) < LANDMARKS and seeds:
        gain = reach[left].sum(0)
        best = int(np.argmax(gain))
        if not gain[best]:
            break
        landmarks.append(seeds[best])
        left &= ~reach[:, best]
    taken = np.array([place[w] for w in landmarks], int)
    for i in np.argsort(-holds.sum(0), kind="stable"):  # then words that no landmark is like
        if len(landmarks) < LANDMARKS and not alike[i, taken].any():
            landmarks.append(seeds[i])
            taken = np.append(taken, i)
    plain = [w for w, _ in sorted(good.items(), key=lambda p: (-p[1], p[0])) if len(w) >= 5][:PLAIN]
    landmarks += [w for w in plain if w not in landmarks] or (["none"] if not landmarks else [])
    triples = Triples(landmarks)
    k = triples.kernel(landmarks).astype(np.float64)
    values, vectors = np.linalg.eigh((k + k.T) / 2)
    root = vectors @ np.diag(1 / np.sqrt(np.maximum(values, 1e-4))) @ vectors.T
    words = sorted(good)
    step = max(1, len(words) // NEGATIVES)
    negatives = words[::step]
    known: dict[str, np.ndarray] = {}

    def mapped(ws: list[str]) -> np.ndarray:
        new = sorted({w for w in ws if w not in known})
        known.update(zip(new, triples.kernel(new) @ root)) if new else None
        return np.array([known[w] for w in ws])

    chosen = [max(bags[i], key=lambda w: (odds(w) if w in bad else -9, w)) for i in toxic if bags[i]]
    w = None
    for _ in range(ROUNDS):
        x = np.vstack((mapped(chosen), mapped(negatives)))
        target = np.concatenate((np.ones(len(chosen)), -np.ones(len(negatives))))
        weight = np.concatenate((np.full(len(chosen), 1 / len(chosen)), np.full(len(negatives), 1 / len(negatives)))) * 1000
        w = _fit_svm(x, target, weight)
        chosen = [bags[i][int(np.argmax(mapped(bags[i]) @ w[:-1]))] for i in toxic if bags[i]]
        hard = sorted({bags[i][int(np.argmax(mapped(bags[i]) @ w[:-1]))] for i in clean if bags[i]})
        negatives = sorted(set(negatives) | set(hard))
    top = np.array([max((mapped(b) @ w[:-1]).max() + w[-1], -5) if b else w[-1] for b in bags])
    slope, shift = _curve(top, y)
    return Model(landmarks, (root @ w[:-1]).astype(np.float32), float(w[-1]), slope, shift)


def _curve(top: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Logistic curve of label on margin, by Newton steps with a little shrinkage."""
    a, v = np.column_stack((top, np.ones(len(top)))), np.zeros(2)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ v, -30, 30)))
        h = (a * (p * (1 - p))[:, None]).T @ a + np.diag((0.05, 0.01))
        step = np.linalg.solve(h, a.T @ (p - y) + np.array((0.05, 0.01)) * v)
        v = v - np.clip(step, -5, 5)
    return float(v[0]), float(v[1])


def labelled_sample(docs: DataFrame, labels: DataFrame, bound: int = TRAIN_TEXTS) -> tuple[list[str], list[int]]:
    """At most bound labelled texts whose crc32(doc_id) mod 4 is not 2; every toxic one weighs as much as a clean one."""
    usable = labels.filter("doc_id is not null and toxic is not null and pmod(crc32(cast(doc_id as string)), 4) <> 2")
    # An id on several rows of labels is toxic if one says so; on several documents its first text counts.
    few = usable.groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    picked = few.filter("toxic = 1").orderBy(F.xxhash64("doc_id"), "doc_id").limit(bound // 2).union(few.filter("toxic = 0").orderBy(F.xxhash64("doc_id"), "doc_id").limit(bound // 2))
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(picked), "doc_id").groupBy("doc_id", "toxic").agg(F.min("text").alias("text")).orderBy("doc_id").collect()  # bound rows
    return [r.text for r in rows], [r.toxic for r in rows]


def fit(docs: DataFrame, labels: DataFrame) -> Model:
    return train(*labelled_sample(docs, labels))


def scores(docs: DataFrame, model: Model, name: str = "score") -> DataFrame:
    """docs with one more column, the score of its text. Null and empty texts get the score of no word at all."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast((model.landmarks, model.weights, model.bias, model.slope, model.shift))
    place = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        leave_room()
        own = Model(*shared.value)
        for batch in batches:
            for lo in range(0, batch.num_rows, 2000):
                part = batch.slice(lo, 2000)
                got = pa.array(own.score(part.column(place).to_pylist()), pa.float64())
                yield pa.RecordBatch.from_arrays([*part.columns, got], [*part.schema.names, name])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))


def toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of docs (doc_id, text).

    Rows with a null doc_id are scored and not held out. Without labels of both kinds every text gets one score.
    """
    out = scores(docs.select("doc_id", "text"), fit(docs, labels))
    held = F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(4)) == 2, F.lit(False))
    return out.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def without_toxic(docs: DataFrame, model: Model) -> DataFrame:
    """docs without the texts whose score reaches THRESHOLD; all columns as they were."""
    (name,) = free_names(docs.columns, "score")
    return scores(docs, model, name).filter(F.col(name) < THRESHOLD).drop(name)
