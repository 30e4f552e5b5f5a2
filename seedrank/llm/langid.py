"""Language identification by a linear-chain conditional random field over words.

Every word of a text is a position of the chain and every language a state.
Emissions are sums of learned weights of the word's character n-grams, affixes
and lexicon entry; transitions between neighbours are learned too, from training
chains spliced of several languages, so that a switch inside a text is cheap
enough to follow and dear enough not to flicker. Forward-backward gives each
word's posterior; a text's language is the one with the largest mean posterior.

The fit runs on the driver over a bounded sample (`per_lang` texts of each of the `most_langs`
commonest languages, `chars_each` characters of each cut on the executors, `chain_words` words
learned from); scoring covers every word of every text.

Defined results. Null, empty or letterless text: `und`, score 0. No labelled
row to learn from: `und`, score 0 everywhere. Null labels teach nothing. Ties
between languages go to the smaller name. Repeated rows and repeated ids are
each answered; columns of the input named like the new ones are replaced.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import flatten_words, gram_hash, hash_share

WORDS = re.compile(r"[^\W\d_]+")


@dataclass
class ChainModel:
    langs: list[str]
    grams: np.ndarray  # 2**bits x languages
    lexicon: dict[str, int]
    lexical: np.ndarray  # (entries + 1) x languages; the last row is for words not in the lexicon
    trans: np.ndarray
    start: np.ndarray
    bits: int


def word_grams(words: list[str], bits: int) -> tuple[list[tuple[np.ndarray, np.ndarray]], np.ndarray, int]:
    """For each kind of gram: positions at which it stands and its hash; where words begin; positions in all."""
    flat, begins = flatten_words(words)
    n = len(flat)
    kinds = []
    for size in (1, 2, 3, 4):
        if n < size:
            continue
        cols = [flat[i : n - size + 1 + i] for i in range(size)]
        ok = np.ones(len(cols[0]), dtype=bool)
        for i in range(1, size):  # may begin with the opening mark and end with the closing one only
            ok &= cols[i] != 2
            ok &= cols[i - 1] != 3
        if size == 1:
            ok &= (cols[0] != 2) & (cols[0] != 3)
        if size == 4:  # affixes: only at either end of the word
            ok &= (cols[0] == 2) | (cols[3] == 3)
        at = np.flatnonzero(ok)
        kinds.append((at, gram_hash([c[at] for c in cols], size, bits)))
    return kinds, begins, n


def emissions(model: ChainModel, words: list[str]) -> np.ndarray:
    """Words x languages."""
    kinds, begins, n = word_grams(words, model.bits)
    at_char = np.zeros((n, len(model.langs)), dtype=np.float32)
    for at, h in kinds:
        at_char[at] += model.grams[h]
    out = np.add.reduceat(at_char, begins, axis=0)
    missing = len(model.lexicon)
    lex = np.fromiter((model.lexicon.get(w, missing) for w in words), dtype=np.int64, count=len(words))
    return out + model.lexical[lex]


def forward_backward(emit: np.ndarray, lens: np.ndarray, trans: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Posteriors of all positions of many chains, in lock step from the longest to the shortest.

    emit holds the chains end to end; lens must not increase. Also returns the
    scaled forward and backward vectors, for the gradient.
    """
    offs = np.cumsum(lens) - lens
    psi = np.exp(emit - emit.max(axis=1, keepdims=True))
    step, alpha, beta = np.exp(trans), np.empty_like(psi), np.ones_like(psi)
    longest = int(lens[0]) if len(lens) else 0
    alive = len(lens) - np.searchsorted(lens[::-1], np.arange(longest), side="right")
    for t in range(longest):
        at = offs[: alive[t]] + t
        a = (psi[at] * np.exp(start)) if t == 0 else (alpha[at - 1] @ step) * psi[at]
        alpha[at] = a / a.sum(axis=1, keepdims=True)
    back = step.T.copy()
    for t in range(longest - 2, -1, -1):
        at = offs[: alive[t + 1]] + t
        b = (psi[at + 1] * beta[at + 1]) @ back
        beta[at] = b / b.sum(axis=1, keepdims=True)
    post = alpha * beta
    return post / post.sum(axis=1, keepdims=True), alpha, psi * beta


def fit_chain(labelled: list[tuple[str, str]], *, bits: int = 17, lexicon_words: int = 400, chain_words: int = 60, rounds: int = 60, l2: float = 1e-5, seed: int = 7) -> ChainModel | None:
    """Fit on (text, language) pairs. Chains are spliced from runs of words of several languages."""
    rng = np.random.default_rng(seed)
    by_lang: dict[str, list[list[str]]] = defaultdict(list)
    for text, lang in sorted(labelled):
        words = WORDS.findall(text.lower())
        if words:
            first = int(rng.integers(0, max(1, len(words) - chain_words)))
            by_lang[lang].append(words[first : first + chain_words])
    langs = sorted(by_lang)
    if not langs:
        return None
    counts = Counter(w for chains in by_lang.values() for c in chains for w in c)
    lexicon = {w: i for i, (w, _) in enumerate(sorted(counts.items(), key=lambda x: (-x[1], x[0]))[:lexicon_words])}
    runs = [(k, c[i : i + 20]) for k, lang in enumerate(langs) for c in by_lang[lang] for i in range(0, len(c), 20)]
    order = rng.permutation(len(runs))
    chains: list[list[tuple[int, list[str]]]] = []
    i = 0
    while i < len(order):
        k = int(rng.integers(1, 4))
        chains.append([runs[j] for j in order[i : i + k]])
        i += k
    chains.sort(key=lambda c: -sum(len(r) for _, r in c))
    vocabulary: dict[str, int] = {}
    ids, gold, lens = [], [], []
    for c in chains:
        lens.append(sum(len(r) for _, r in c))
        for k, r in c:
            gold += [k] * len(r)
            ids += [vocabulary.setdefault(w, len(vocabulary)) for w in r]
    words, L = list(vocabulary), len(langs)
    ids_, gold_, lens_ = np.array(ids), np.array(gold), np.array(lens)
    kinds, begins, n = word_grams(words, bits)
    word_at = np.searchsorted(begins, np.arange(n), side="right") - 1
    feats = np.concatenate([h for _, h in kinds])
    feat_word = np.concatenate([word_at[at] for at, _ in kinds])
    used, feats = np.unique(feats, return_inverse=True)  # only what is seen is fitted
    lex = np.fromiter((lexicon.get(w, len(lexicon)) for w in words), dtype=np.int64, count=len(words))
    params = [np.zeros((len(used), L)), np.zeros((len(lexicon) + 1, L)), np.eye(L), np.zeros(L)]
    speed = [np.full_like(p, 1e-6) for p in params]
    onehot = np.eye(L)[gold_]
    starts = np.cumsum(lens_) - lens_
    inner = np.ones(len(ids_), dtype=bool)
    inner[starts] = False
    here = np.flatnonzero(inner)
    seen = np.zeros((L, L))
    np.add.at(seen, (gold_[here - 1], gold_[here]), 1)
    total = len(ids_)
    by_feat, by_word = np.argsort(feats, kind="stable"), np.argsort(feat_word, kind="stable")
    feat_starts = np.searchsorted(feats[by_feat], np.arange(len(used)))
    word_starts = np.searchsorted(feat_word[by_word], np.arange(len(words)))
    for _ in range(rounds):
        e_word = np.add.reduceat(params[0][feats[by_word]], word_starts, axis=0) + params[1][lex]
        post, alpha, heavy = forward_backward(e_word[ids_], lens_, params[2], params[3])
        pair = alpha[here - 1][:, :, None] * np.exp(params[2])[None] * heavy[here][:, None, :]
        pair /= pair.sum(axis=(1, 2), keepdims=True)
        g_word = np.zeros((len(words), L))
        np.add.at(g_word, ids_, post - onehot)
        g_lex = np.zeros_like(params[1])
        np.add.at(g_lex, lex, g_word)
        grads = [np.add.reduceat(g_word[feat_word[by_feat]], feat_starts, axis=0), g_lex, pair.sum(axis=0) - seen, (post - onehot)[starts].sum(axis=0)]
        for p, g, s in zip(params, grads, speed, strict=True):
            g = g / total + l2 * p
            s += g * g
            p -= 0.3 * g / np.sqrt(s)
    grams = np.zeros((1 << bits, L), dtype=np.float32)
    grams[used] = params[0]
    return ChainModel(langs, grams, lexicon, params[1].astype(np.float32), params[2].astype(np.float32), params[3].astype(np.float32), bits)


class WordTable:
    """Emissions of the words met so far in a task; begun anew once it holds `most` words, so its memory is bounded."""

    def __init__(self, model: ChainModel, most: int = 300_000):
        self.model, self.most = model, most
        self.clear()

    def clear(self) -> None:
        self.index: dict[str, int] = defaultdict()
        self.index.default_factory = self.index.__len__
        self.rows = np.empty((0, len(self.model.langs)), dtype=np.float32)

    def of(self, texts: list[list[str]]) -> np.ndarray:
        """Emissions of all words of the texts, end to end."""
        if len(self.index) > self.most:
            self.clear()
        index = self.index
        ids = np.fromiter((index[w] for ws in texts for w in ws), dtype=np.int64)
        if len(index) > len(self.rows):
            new = list(islice(index, len(self.rows), None))
            self.rows = np.concatenate([self.rows, *(emissions(self.model, new[a : a + 50_000]) for a in range(0, len(new), 50_000))])
        return self.rows[ids]


def tag_texts(model: ChainModel | None, texts: list[str | None], words_at_once: int = 200_000, table: WordTable | None = None) -> Iterator[tuple[int, list[str], np.ndarray]]:
    """(index, words, posteriors of each word) of each text with a letter, whole, a bounded number of words at a time."""
    if model is None:
        return
    table = table or WordTable(model)
    held: list[tuple[int, list[str]]] = []
    size = 0

    def flush() -> Iterator[tuple[int, list[str], np.ndarray]]:
        held.sort(key=lambda x: -len(x[1]))
        lens = np.array([len(ws) for _, ws in held])
        post, _, _ = forward_backward(table.of([ws for _, ws in held]), lens, model.trans, model.start)
        for (i, ws), end, n in zip(held, np.cumsum(lens), lens, strict=True):
            yield i, ws, post[end - n : end]

    # Texts of like length go together: a block takes as many steps as its longest text has words.
    for i in sorted(range(len(texts)), key=lambda i: -len(texts[i] or "")):
        words = WORDS.findall(texts[i].lower()) if texts[i] else []
        if words and any(c.isalpha() for w in words for c in w):
            held.append((i, words))
            size += len(words)
            if size >= words_at_once:
                yield from flush()
                held, size = [], 0
    if held:
        yield from flush()


def training_sample(docs: DataFrame, text: str, lang: str, usable: Column, key: str, per_lang: int, most_langs: int, chars_each: int) -> list[tuple[str, str]]:
    """About `per_lang` usable texts of each of the `most_langs` commonest languages, at most twice that, picked by a hash of the key.

    Of a text at most `chars_each` characters in a row come to the driver, from a place the hash picks.
    """
    rows = docs.filter(usable & F.col(lang).isNotNull() & F.col(text).isNotNull()).select(F.col(key).alias("k"), F.col(text).alias("t"), F.col(lang).alias("g"))
    counts = rows.groupBy("g").count().orderBy(F.col("count").desc(), "g").limit(most_langs).collect()
    if not counts:
        return []
    share = F.element_at(F.create_map(*[F.lit(x) for r in counts for x in (r["g"], min(1.0, per_lang / r["count"]))]), F.col("g"))
    got = rows.filter(F.coalesce(hash_share(F.col("k"), 11), F.lit(0.0)) < F.coalesce(share, F.lit(0.0)))
    start = F.floor(F.coalesce(hash_share(F.col("k"), 13), F.lit(0.0)) * F.greatest(F.length("t") - chars_each + 1, F.lit(1))).cast("int") + 1
    got = got.select(F.substring("t", start, F.lit(chars_each)).alias("t"), "g").limit(2 * per_lang * len(counts)).collect()
    return [(r["t"], r["g"]) for r in got]


def predict_languages(docs: DataFrame, model: ChainModel | None, *, text: str = "text", keep: list[Column | str] | None = None) -> DataFrame:
    """The columns of `keep` (default: all) with lang_pred, score, n_switches (changes of the likeliest language from word to word)."""
    new = ["lang_pred", "score", "n_switches"]
    kept = docs.select(*(keep if keep is not None else ["*"]))
    kept_names = [c for c in kept.columns if c.lower() not in new]
    there = keep is None and text in kept_names  # then the text travels once
    base = kept.select(kept_names) if there else docs.select(*(keep if keep is not None else kept_names), F.col(text).alias("__text"))
    text_at = kept_names.index(text) if there else -1
    names = [*kept_names, *new]
    schema = ", ".join([*(f"`{c}` {base.schema[c].dataType.simpleString()}" for c in kept_names), "lang_pred string", "score double", "n_switches long"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = WordTable(model) if model is not None else None
        for b in batches:
            texts = b.column(text_at if text_at >= 0 else b.num_columns - 1).to_pylist()
            pred, score, switches = ["und"] * len(texts), [0.0] * len(texts), [0] * len(texts)
            for i, _, post in tag_texts(model, texts, table=words):
                mean = post.mean(axis=0, dtype=np.float64)
                k = int(np.argmax(mean))
                best = post.argmax(axis=1)
                pred[i], score[i], switches[i] = model.langs[k], min(1.0, float(mean[k])), int((best[1:] != best[:-1]).sum())
            yield pa.RecordBatch.from_arrays([*(b.column(i) for i in range(len(kept_names))), pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.array(switches, pa.int64())], names=names)

    return base.mapInArrow(run, schema)


def language_spans(docs: DataFrame, model: ChainModel | None, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Code-switched texts cut where the likeliest language changes: key, first_word, n_words, lang, mean posterior."""
    base = docs.select(F.col(key).alias("__key"), F.col(text).alias("__text"))
    schema = f"`{key}` {base.schema[0].dataType.simpleString()}, first_word long, n_words long, lang string, score double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keys, at, first, count, lang, score = b.column("__key"), [], [], [], [], []
            for i, _, post in tag_texts(model, b.column("__text").to_pylist()):
                best = post.argmax(axis=1)
                cuts = np.concatenate([[0], np.flatnonzero(best[1:] != best[:-1]) + 1, [len(best)]])
                for a, z in zip(cuts[:-1], cuts[1:], strict=True):
                    at.append(i)
                    first.append(int(a))
                    count.append(int(z - a))
                    lang.append(model.langs[best[a]])
                    score.append(float(post[a:z, best[a]].mean()))
            yield pa.RecordBatch.from_arrays([keys.take(pa.array(at, pa.int64())), pa.array(first, pa.int64()), pa.array(count, pa.int64()), pa.array(lang, pa.string()), pa.array(score, pa.float64())], names=[key, "first_word", "n_words", "lang", "score"])

    return base.mapInArrow(run, schema)


def identify_languages(docs: DataFrame, *, per_lang: int = 400, most_langs: int = 256, chars_each: int = 20_000, key: str = "doc_id", text: str = "text", lang: str = "lang", usable: Column | None = None, keep: list[Column | str] | None = None) -> DataFrame:
    """Fit on a bounded sample of labelled rows for which `usable` holds, then predict every row."""
    model = fit_chain(training_sample(docs, text, lang, F.lit(True) if usable is None else usable, key, per_lang, most_langs, chars_each))
    return predict_languages(docs, model, text=text, keep=keep)
