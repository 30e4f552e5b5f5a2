"""Toxicity by a subsequence-kernel support vector machine with Nyström landmarks, trained on labelled sentences.

Two words are alike by the letters they share in order: every subsequence of
`order` letters (word ends included as letters) that spans at most `span`
letters counts decay**span, so letters put in between weaken a match but do not
undo it. Marks inside a word and letters set apart by spaces are folded away
first. The kernel of two sentences is the sum over their pairs of words, over the
root of their lengths; a sentence is what ends with . ! or ?, at most `sentence` words.

Landmarks are words of the labelled sentences: half those whose share of toxic texts
is furthest above that of clean ones, half drawn at random. A word's Nyström features
are its kernel values against them times the inverse root of the landmarks' own
kernel matrix, a sentence's the sum of its words'. A linear SVM (squared hinge loss)
learns the sentences' labels. A label is of a whole text, and of a toxic one only some
sentences need be so; hence the machine is fitted again a few times, each time
with those sentences of toxic texts as toxic that the one before told as such, at least one a text.
As the kernel is a sum over subsequences, the trained machine folds into one weight a
subsequence, and scoring costs no kernel evaluation. Subsequences are hashed to 2**BITS
weights, so two of them may share one; the labels' loss is then over their sum.

What one word adds to a margin then tells texts of any length apart without their other
words' noise: a text's score is a logistic function of its words' parts, in units of the
largest that toxic texts have in the median, fitted on texts that the machine was not fitted on.

The fit runs on the driver over about `per_class` labelled texts a class, each of at most
`chars_each` characters (longer ones are not learned from); scoring reads every word of every text.

Defined results. Null, empty or letterless text: the score of a text without any
margin. No labels of both classes to learn from: score 0. Repeated rows are each answered.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import flatten_words, gram_hash, hash_share

NOT_LETTERS = re.compile(r"[\W\d_]+")
BITS = 18


#: Fixed value: what ends a sentence, marks put after a word aside.
SENTENCE_END = re.compile(r"[.!?…]")


@dataclass
class KernelModel:
    weights: np.ndarray  # one a subsequence hash
    bias: float  # of a word that adds nothing
    logistic: np.ndarray
    order: int
    span: int
    decay: float


def subsequences(words: list[str], order: int, span: int, decay: float) -> Iterator[tuple[np.ndarray, np.ndarray, float]]:
    """For each gap pattern: the word of each occurrence, its hash, its weight."""
    flat, begins = flatten_words(words)
    word = np.repeat(np.arange(len(words)), np.diff(np.append(begins, len(flat))))
    for inner in combinations(range(1, span), order - 1):
        last = inner[-1]
        if len(flat) <= last:
            continue
        at = np.flatnonzero(word[: len(flat) - last] == word[last:])
        yield word[at], gram_hash([flat[at + o] for o in (0, *inner)], 0, BITS), decay ** (last + 1 - order)


def norms(words: list[str], order: int, span: int, decay: float) -> np.ndarray:
    total = np.zeros(len(words))
    for word, _, w in subsequences(words, order, span, decay):
        total += w * w * np.bincount(word, minlength=len(words))
    return np.sqrt(np.maximum(total, 1e-12))


def margins(model: KernelModel, words: list[str], at_once: int = 50_000) -> np.ndarray:
    """What each word adds to its sentence's margin, and the bias."""
    out = [np.zeros(0)]
    for a in range(0, len(words), at_once):
        some = words[a : a + at_once]
        total = np.zeros(len(some))
        for word, h, w in subsequences(some, model.order, model.span, model.decay):
            total += w * np.bincount(word, weights=model.weights[h], minlength=len(some))
        out.append(total / norms(some, model.order, model.span, model.decay) + model.bias)
    return np.concatenate(out)


def counted(words: list[str]) -> np.ndarray:
    return np.fromiter((len(w) >= 3 for w in words), dtype=bool, count=len(words))


def tokens(text: str | None) -> list[str]:
    return text.lower().split() if text else []


class Folded:
    """Distinct words of many texts, folded to their letters; of each token its word, sentence and text."""

    def __init__(self, texts: list[str | None], sentence: int = 24):
        raw: dict[str, int] = defaultdict()
        raw.default_factory = raw.__len__
        lens, ids = [], []
        for t in texts:
            ws = tokens(t)
            lens.append(len(ws))
            ids += [raw[w] for w in ws]
        folded: dict[str, int] = {}
        to = np.fromiter((folded.setdefault(NOT_LETTERS.sub("", w), len(folded)) for w in raw), dtype=np.int64, count=len(raw))
        closes = np.fromiter((SENTENCE_END.search(w) is not None for w in raw), dtype=bool, count=len(raw))
        raw_ids = np.array(ids, dtype=np.int64)
        del ids
        ids_, text_of = to[raw_ids] if len(raw_ids) else raw_ids, np.repeat(np.arange(len(texts)), lens)
        # A sentence begins with a text, after a closing word, and every `sentence` words.
        new = np.ones(len(ids_), dtype=bool)
        if len(ids_):
            new[1:] = (text_of[1:] != text_of[:-1]) | closes[raw_ids[:-1]]
            at = np.arange(len(ids_))
            new |= (at - np.maximum.accumulate(np.where(new, at, 0))) % sentence == 0
        sentence_of = np.cumsum(new) - 1
        # Letters set apart: four or more single letters in a row are a word as well.
        letters = np.fromiter((len(w) for w in folded), dtype=np.int64, count=len(folded))
        single = np.append(letters[ids_] == 1, False) if len(ids_) else np.zeros(1, dtype=bool)
        edge = np.flatnonzero(np.diff(np.concatenate([[False], single]).astype(np.int8)))
        names, more_ids, more_at = list(folded), [], []
        for a, z in zip(edge[::2], edge[1::2], strict=False):
            for t in np.unique(text_of[a:z]):
                run = np.arange(a, z)[text_of[a:z] == t]
                if len(run) >= 4:
                    more_ids.append(folded.setdefault("".join(names[ids_[i]] for i in run), len(folded)))
                    more_at.append(int(run[0]))
        self.words = list(folded)
        more = np.array(more_at, dtype=np.int64)
        self.ids = np.concatenate([ids_, np.array(more_ids, dtype=np.int64)])
        self.sentence_of = np.concatenate([sentence_of, sentence_of[more]])
        self.n, self.sentences = len(texts), int(new.sum())
        self.text_of = text_of[new]  # of each sentence
        self.scale = np.sqrt(np.maximum(1, np.bincount(self.sentence_of, weights=counted(self.words)[self.ids] if self.words else None, minlength=self.sentences)))

    def features(self, margin: np.ndarray) -> np.ndarray:
        """Of each text: its words' largest margin, the (logged) sum of positive ones, that over the root of its length, and (logged) how many."""
        if not len(self.words):
            return np.tile([-1.0, 0.0, 0.0, 0.0], (self.n, 1))
        m = np.where(counted(self.words), np.clip(margin, -2.0, 2.0), -1.0)[self.ids]
        of, top = self.text_of[self.sentence_of], np.full(self.n, -1.0)
        np.maximum.at(top, of, m)
        total = np.bincount(of, weights=np.maximum(m, 0), minlength=self.n)
        hits = np.bincount(of, weights=m > 0, minlength=self.n)
        size = np.bincount(of, minlength=self.n)
        return np.stack([top, np.log1p(total), 4 * total / np.sqrt(np.maximum(size, 1)), np.log1p(hits)], axis=1)


def landmark_words(texts: Folded, toxic: np.ndarray, landmarks: int, rng: np.random.Generator) -> list[str]:
    """Half by how far their share of toxic texts stands above that of clean ones, half at random."""
    pair = np.unique(texts.text_of[texts.sentence_of] * len(texts.words) + texts.ids)
    text, word = pair // len(texts.words), pair % len(texts.words)
    inside, outside = (np.bincount(word[toxic[text] == side], minlength=len(texts.words)) for side in (True, False))
    a, b = inside / max(1, toxic.sum()), outside / max(1, (~toxic).sum())
    usable = np.flatnonzero(counted(texts.words))
    contrast = (a - b) / np.sqrt(a + b + 1 / texts.n)  # a share's difference in units of its own noise
    first = usable[np.argsort(-contrast[usable], kind="stable")][: landmarks // 2]
    rest = np.setdiff1d(usable, first)
    drawn = rng.choice(rest, min(len(rest), landmarks - len(first)), replace=False)
    return [texts.words[i] for i in (*first, *np.sort(drawn))]


def add_rows(out: np.ndarray, to: np.ndarray, table: np.ndarray, at: np.ndarray, times: float = 1.0) -> None:
    """out[to] += times * table[at] for ascending `to`: first each target's first row, then its second, and so on."""
    if not len(to):
        return
    begin = np.flatnonzero(np.append(True, to[1:] != to[:-1]))
    nth = np.arange(len(to), dtype=np.int32) - np.repeat(begin.astype(np.int32), np.diff(np.append(begin, len(to))))
    order = np.argsort(nth, kind="stable").astype(np.int32)
    for part in np.split(order, np.cumsum(np.bincount(nth))[:-1]):
        for some in np.array_split(part, 1 + len(part) // 20_000):  # the gathered rows stay within some MB
            out[to[some]] += times * table[at[some]]


class Nystroem:
    """Kernel values against landmarks by their subsequences, and the features made of them."""

    def __init__(self, marks: list[str], order: int, span: int, decay: float):
        self.how = (order, span, decay)
        occurring = list(subsequences(marks, *self.how))
        self.used = np.unique(np.concatenate([h for _, h, _ in occurring])) if occurring else np.zeros(0, dtype=np.int64)
        table = np.zeros((len(self.used) + 1, len(marks)))
        for word, h, w in occurring:
            np.add.at(table, (np.searchsorted(self.used, h), word), w)
        self.table = (table / norms(marks, *self.how)).astype(np.float32)
        self.where = np.full(1 << BITS, len(self.used))
        self.where[self.used] = np.arange(len(self.used))
        value, vector = np.linalg.eigh(self.kernel(marks))
        self.root = vector @ np.diag(1 / np.sqrt(np.maximum(value, 1e-3))) @ vector.T

    def kernel(self, words: list[str]) -> np.ndarray:
        """words x landmarks."""
        out = np.zeros((len(words), self.table.shape[1]), dtype=np.float32)
        for word, h, w in subsequences(words, *self.how):
            at = self.where[h]
            known = at < len(self.used)
            add_rows(out, word[known], self.table, at[known], w)
        return out / norms(words, *self.how)[:, None]

    def features(self, words: list[str]) -> np.ndarray:
        return (self.kernel(words) @ self.root) * counted(words)[:, None]

    def folded(self, theta: np.ndarray) -> np.ndarray:
        """One weight a subsequence hash that gives a word's features times theta."""
        weights = np.zeros(1 << BITS, dtype=np.float32)
        weights[self.used] = self.table[:-1] @ (self.root @ theta)
        return weights


def svm(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: np.ndarray, theta: np.ndarray) -> np.ndarray:
    """Squared hinge loss by Newton's method from `theta` on: a weighted ridge solve on the rows inside the margin."""
    active = y * (x @ theta.astype(x.dtype)) < 1
    for _ in range(30):
        square, pull = np.diag(ridge), np.zeros(len(theta))
        for a in range(0, len(x), 20_000):
            on = active[a : a + 20_000]
            part, w = x[a : a + 20_000][on].astype(float), weight[a : a + 20_000][on]
            square = square + (part * w[:, None]).T @ part
            pull += part.T @ (w * y[a : a + 20_000][on])
        theta = np.linalg.solve(square, pull)
        now = y * (x @ theta.astype(x.dtype)) < 1
        if (now == active).all():
            break
        active = now
    return theta


def fit_sentences(rows: list[tuple[str, int]], *, landmarks: int, order: int, span: int, decay: float, sentence: int, rounds: int = 5, most: int = 60_000, seed: int = 5) -> KernelModel:
    """The machine of sentences from (text, 0 or 1) rows; of clean sentences at most `most` are drawn to learn from."""
    rng = np.random.default_rng(seed)
    texts = Folded([t for t, _ in rows], sentence)
    toxic = np.array([y == 1 for _, y in rows])
    of_toxic = toxic[texts.text_of]
    clean = np.flatnonzero(~of_toxic)
    kept = np.sort(np.concatenate([np.flatnonzero(of_toxic), rng.choice(clean, min(len(clean), most), replace=False)]))
    model = KernelModel(np.zeros(1 << BITS, dtype=np.float32), -1.0, np.zeros(5), order, span, decay)
    if not counted(texts.words).any():
        return model
    marks = Nystroem(landmark_words(texts, toxic, landmarks, rng), order, span, decay)
    # Sentence features: sums of their words' over the root of their number, some words at a time.
    spot = np.full(texts.sentences, -1)
    spot[kept] = np.arange(len(kept))
    token = np.flatnonzero(spot[texts.sentence_of] >= 0)
    used, word = np.unique(texts.ids[token], return_inverse=True)
    word, row = word.astype(np.int32), spot[texts.sentence_of[token]].astype(np.int32)
    del token
    order = np.lexsort((row, word // 20_000)).astype(np.int32)
    word, row = word[order], row[order]
    del order
    x = np.zeros((len(kept), marks.table.shape[1] + 1), dtype=np.float32)
    for a in range(0, len(used), 20_000):
        some = [texts.words[i] for i in used[a : a + 20_000]]
        at = slice(*np.searchsorted(word // 20_000, [a // 20_000, a // 20_000 + 1]))
        add_rows(x[:, :-1], row[at], marks.kernel(some) * counted(some)[:, None], word[at] - a)
    for a in range(0, len(x), 20_000):
        x[a : a + 20_000, :-1] = x[a : a + 20_000, :-1] @ marks.root / texts.scale[kept[a : a + 20_000], None]
    x[:, -1] = 1
    bag, maybe = texts.text_of[kept], of_toxic[kept]
    y, ridge = np.where(maybe, 1.0, -1.0), 1e-4 * np.append(np.ones(x.shape[1] - 1), 0.01)
    theta = np.zeros(x.shape[1])
    for _ in range(rounds):
        weight = np.where(y > 0, 1 / max(1, (y > 0).sum()), 1 / max(1, (y < 0).sum()))
        theta = svm(x, y, weight, ridge, theta)
        out = x @ theta.astype(x.dtype)
        best = np.full(texts.n, -np.inf)
        np.maximum.at(best, bag[maybe], out[maybe])
        now = np.where(maybe & ((out > 0) | (out >= best[bag])), 1.0, -1.0)
        if (now == y).all():
            break
        y = now
    model.weights = marks.folded(theta[:-1])
    # The same scale for every fit: a word that adds nothing at -1, the largest of a toxic text at 1 in the median.
    part, of = np.where(counted(texts.words), margins(model, texts.words) + 1, 0.0)[texts.ids], texts.text_of[texts.sentence_of]
    top = np.zeros(texts.n)
    np.maximum.at(top, of, part)
    model.weights *= 2 / max(float(np.median(top[toxic])), 1e-6)
    return model


def fit_kernel(labelled: list[tuple[str, int]], *, landmarks: int = 160, order: int = 4, span: int = 6, decay: float = 0.8, sentence: int = 24) -> KernelModel | None:
    """Fit on (text, 0 or 1) pairs: sentences of all of them, the logistic function of a text on margins of a machine of the other half."""
    rows = sorted({(t, y) for t, y in labelled if t})
    halves = rows[::2], rows[1::2]
    if any(len({y for _, y in h}) < 2 for h in halves):
        return None
    how = {"landmarks": landmarks, "order": order, "span": span, "decay": decay, "sentence": sentence}
    seen = []
    for own, other in (halves, halves[::-1]):
        machine, texts = fit_sentences(own, **how), Folded([t for t, _ in other], sentence)
        seen.append(np.column_stack([texts.features(margins(machine, texts.words)), np.ones(texts.n)]))
    x = np.concatenate(seen)
    y = np.array([y for _, y in (*halves[1], *halves[0])], dtype=float)
    model = fit_sentences(rows, **how)
    beta = np.zeros(5)
    for _ in range(50):  # Newton's steps with a little ridge
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + 0.05 * np.eye(5)
        move = np.linalg.solve(h, x.T @ (y - p) - 0.05 * beta)
        beta += np.clip(move, -2, 2)
        if np.abs(move).max() < 1e-8:
            break
    model.logistic = beta
    return model


def score_texts(model: KernelModel | None, texts: list[str | None], chars_at_once: int = 2_000_000) -> np.ndarray:
    out = np.zeros(len(texts))
    if model is None:
        return out
    a = 0
    while a < len(texts):
        z, size = a, 0
        while z < len(texts) and (z == a or size < chars_at_once):
            size += len(texts[z] or "")
            z += 1
        folded = Folded(texts[a:z])
        x = folded.features(margins(model, folded.words) if folded.words else np.zeros(0))
        out[a:z] = 1 / (1 + np.exp(-np.clip(x @ model.logistic[:-1] + model.logistic[-1], -30, 30)))
        a = z
    return out


def labelled_sample(docs: DataFrame, labels: DataFrame, key: str, text: str, label: str, usable: Column, per_class: int, chars_each: int) -> list[tuple[str, int]]:
    """About `per_class` labelled texts of each class, at most twice that, picked by a hash of the key; none of more than `chars_each` characters."""
    rows = labels.filter(usable & F.col(label).isNotNull() & F.col(key).isNotNull()).select(F.col(key).alias("k"), F.col(label).cast("int").alias("y"))
    counts = {r["y"]: r["count"] for r in rows.groupBy("y").count().collect() if r["y"] in (0, 1)}
    pick = F.lit(False)
    for y, n in counts.items():
        pick = pick | ((F.col("y") == y) & (hash_share(F.col("k"), 23) < per_class / n))
    chosen = rows.filter(pick).limit(4 * per_class)  # bounded, so it may be broadcast
    got = docs.filter(F.col(text).isNotNull() & (F.length(text) <= chars_each)).select(F.col(key).alias("k"), F.col(text).alias("t")).join(F.broadcast(chosen), "k").select("t", "y").limit(8 * per_class).collect()
    return [(r["t"], r["y"]) for r in got]


def score_toxicity(docs: DataFrame, labels: DataFrame, *, key: str = "doc_id", text: str = "text", label: str = "toxic", usable: Column | None = None, per_class: int = 1500, chars_each: int = 20_000) -> DataFrame:
    """key, score of every row."""
    model = fit_kernel(labelled_sample(docs, labels, key, text, label, F.lit(True) if usable is None else usable, per_class, chars_each))
    base = docs.select(F.col(key).alias("__key"), F.col(text).alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("__key"), pa.array(score_texts(model, b.column("__text").to_pylist()), pa.float64())], names=[key, "score"])

    return base.mapInArrow(run, f"`{key}` {base.schema[0].dataType.simpleString()}, score double")
