"""Language identification by a linear-chain conditional random field on words.

Each word of a line is a position; its label is a language.  The score of a
label at a word is the sum of learned weights of the word's features: affixes
of one to four letters, letter pairs and triples, the word's shape, and
membership in each language's lexicon (words that the training sample uses far
more in that language).  Learned transitions tie neighbouring labels, so
code-switched text is cut where the evidence turns.  Labels of words come from
forward-backward; the language of a document is the label with the largest
sum of marginals over all its words, and the score is its share.

Training uses the labels of whole documents as the labels of their words, on a
bounded sample: about ``SAMPLE_PER_LANGUAGE`` documents of each language (all of
a rarer one, and never more than three times as many in all), chosen by a hash
of id and text, repeated rows once, each read up to ``SAMPLE_CHARS`` characters;
the same rows give the same sample, however they are dealt.  Prediction reads
every text whole.  Every labelled language is a label, whatever their number or
the length of its documents.  The fit runs on the driver on that sample, and
the model (a fixed number of weights) is broadcast.

Lines are sequences; a line of more than ``CHAIN`` words is cut into chains of
that length.  Scores of words are remembered in a bounded table, and all lines
of a batch run forward-backward side by side, so cost is linear in the words.

Defined results: a null text, or one without a letter, is ``und`` with score
0; ties go to the language first in the alphabet; repeated rows are predicted
each for itself; an empty table gives an empty result; without any labelled
row every text is ``und``; other columns are ignored.
"""

from __future__ import annotations

import pickle
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .workers import trimmed

SAMPLE_PER_LANGUAGE = 300
#: What training reads of a longer document.
SAMPLE_CHARS = 100_000
CHAIN = 64
#: Hashed feature space.
BITS = 16
EPOCHS = 4
LEXICON = 400
#: Words that a worker remembers.
WORDS = 400_000
UNKNOWN = "und"

_WORD = re.compile(r"[^\W\d_]+(?:['’][^\W\d_]+)*")
_hash = zlib.crc32


def words_of(line: str) -> list[str]:
    return _WORD.findall(line.lower())


def features(word: str, lexicons: dict[str, int]) -> list[int]:
    """Feature numbers below 2 ** BITS, the lexicon features behind them."""
    marked = f"<{word}>"
    named = [f"p{word[:k]}" for k in (1, 2, 3, 4) if k <= len(word)]
    named += [f"s{word[-k:]}" for k in (1, 2, 3, 4) if k <= len(word)]
    named += ["g" + marked[i : i + 2] for i in range(len(marked) - 1)]
    named += ["g" + marked[i : i + 3] for i in range(len(marked) - 2)]
    named.append(f"l{min(len(word), 12)}")
    named.append("a" if word.isascii() else "u")
    mask = (1 << BITS) - 1
    found = [_hash(n.encode()) & mask for n in named]
    if word in lexicons:
        found.append((1 << BITS) + lexicons[word])
    return found


@dataclass
class Model:
    languages: list[str]
    weights: np.ndarray  # (2 ** BITS + languages, languages)
    transitions: np.ndarray  # (languages, languages), from row to column
    lexicons: dict[str, int]

    def emission(self, word: str) -> np.ndarray:
        f = features(word, self.lexicons)
        return self.weights[f].sum(axis=0) / np.sqrt(len(f))


def _chains(words: list[str]) -> Iterator[list[str]]:
    for at in range(0, len(words), CHAIN):
        yield words[at : at + CHAIN]


def _logsum(a: np.ndarray, axis: int) -> np.ndarray:
    top = a.max(axis=axis, keepdims=True)
    return (top + np.log(np.exp(a - top).sum(axis=axis, keepdims=True))).squeeze(axis)


def forward_backward(scores: np.ndarray, lengths: np.ndarray, transitions: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Marginals (chains, steps, labels) and expected transitions, for chains padded at the end.

    Works on scaled probabilities; steps behind a chain's end stay zero.
    """
    chains, steps, labels = scores.shape
    psi = np.exp(scores - scores.max(axis=2, keepdims=True))
    t = np.exp(transitions - transitions.max())
    alpha, beta = np.zeros_like(psi), np.zeros_like(psi)
    a = psi[:, 0] / psi[:, 0].sum(axis=1, keepdims=True)
    alpha[:, 0] = a
    for k in range(1, steps):
        a = (a @ t) * psi[:, k]
        a /= a.sum(axis=1, keepdims=True)
        alpha[:, k] = a
    live = np.arange(steps)[None, :] < lengths[:, None]
    b = np.ones((chains, labels), dtype=psi.dtype)
    beta[:, steps - 1] = b
    expected = np.zeros((labels, labels))
    for k in range(steps - 2, -1, -1):
        more = live[:, k + 1]
        tail = psi[:, k + 1] * b
        mass = ((alpha[:, k] @ t) * tail).sum(axis=1, keepdims=True)
        expected += t * ((alpha[:, k] / mass)[more].T @ tail[more])
        new = tail @ t.T
        new /= new.sum(axis=1, keepdims=True)
        b = np.where(more[:, None], new, 1.0).astype(psi.dtype)
        beta[:, k] = b
    marginal = alpha * beta
    marginal /= marginal.sum(axis=2, keepdims=True)
    marginal[~live] = 0
    return marginal, expected


def marginals(scores: np.ndarray, lengths: np.ndarray, transitions: np.ndarray) -> np.ndarray:
    """As ``forward_backward`` without expectations, for prediction."""
    chains, steps, labels = scores.shape
    psi = np.exp(scores - scores.max(axis=2, keepdims=True))
    t = np.exp(transitions - transitions.max()).astype(psi.dtype)
    alpha = np.empty_like(psi)
    a = psi[:, 0]
    alpha[:, 0] = a
    for k in range(1, steps):
        a = (a @ t) * psi[:, k]
        a /= a.sum(axis=1, keepdims=True)
        alpha[:, k] = a
    b = np.ones((chains, labels), dtype=psi.dtype)
    for k in range(steps - 2, -1, -1):
        new = (psi[:, k + 1] * b) @ t.T
        new /= new.sum(axis=1, keepdims=True)
        b = np.where((lengths > k + 1)[:, None], new, psi.dtype.type(1))
        alpha[:, k] *= b
    alpha /= alpha.sum(axis=2, keepdims=True)
    return alpha


def train(samples: list[tuple[str, str]], seed: int = 5) -> Model:
    """Fit on (text, language) pairs by stochastic gradient (Adagrad) on the chains' likelihood."""
    languages = sorted({lang for _, lang in samples})
    of = {lang: k for k, lang in enumerate(languages)}
    n = len(languages)
    counts = [Counter() for _ in languages]
    chains: list[tuple[int, list[str]]] = []
    for text, lang in samples:
        for line in text.split("\n"):
            words = words_of(line)
            counts[of[lang]].update(words)
            chains += [(of[lang], c) for c in _chains(words)]
    totals = [sum(c.values()) + 1 for c in counts]
    lexicons = {}
    for k, c in enumerate(counts):
        ranked = [w for w, _ in sorted(c.items(), key=lambda x: (-x[1], x[0]))[: 4 * LEXICON]]
        apart = [w for w in ranked if all(c[w] / totals[k] > 3 * o[w] / totals[j] for j, o in enumerate(counts) if j != k)]
        lexicons |= {w: k for w in apart[:LEXICON]}
    model = Model(languages, np.zeros(((1 << BITS) + n, n)), np.zeros((n, n)), lexicons)
    if not chains:
        return model
    rng = np.random.default_rng(seed)
    feats: dict[str, np.ndarray] = {}
    for _, c in chains:
        for w in c:
            if w not in feats:
                feats[w] = np.array(features(w, lexicons))
    grad2, grad2_t = np.full_like(model.weights, 1e-2), np.full_like(model.transitions, 1e-2)
    for _ in range(EPOCHS):
        order = rng.permutation(len(chains))
        for at in range(0, len(order), 512):
            batch = [chains[i] for i in order[at : at + 512]]
            lengths = np.array([len(c) for _, c in batch])
            gold = np.repeat([lang for lang, _ in batch], lengths)
            row = np.repeat(np.arange(len(batch)), lengths)
            col = np.concatenate([np.arange(k) for k in lengths])
            fs = [feats[w] for _, c in batch for w in c]
            size = np.array([len(f) for f in fs])
            flat, edge = np.concatenate(fs), np.concatenate([[0], np.cumsum(size)[:-1]])
            norm = np.sqrt(size)[:, None]
            scores = np.zeros((len(batch), lengths.max(), n))
            scores[row, col] = np.add.reduceat(model.weights[flat], edge, axis=0) / norm
            marginal, expected = forward_backward(scores, lengths, model.transitions)
            slope = -marginal[row, col]
            slope[np.arange(len(gold)), gold] += 1
            used, inverse = np.unique(flat, return_inverse=True)
            per_word = np.repeat(slope / norm, size, axis=0)
            g = np.stack([np.bincount(inverse, per_word[:, j], len(used)) for j in range(n)], axis=1)
            grad2[used] += g * g
            model.weights[used] += 0.2 * g / np.sqrt(grad2[used])
            gold_t = np.zeros((n, n))
            for lang, c in batch:
                gold_t[lang, lang] += len(c) - 1
            # documents of one language would drive switches to minus infinity: a prior holds them back
            gt = (gold_t - expected) / max(1, len(gold)) - 0.02 * model.transitions
            grad2_t += gt * gt
            model.transitions += 0.1 * gt / np.sqrt(grad2_t)
    model.weights = model.weights.astype(np.float32)
    model.transitions = model.transitions.astype(np.float32)
    return model


class Labeller:
    """Applies a model to batches of texts, remembering words' scores."""

    def __init__(self, model: Model):
        self.model = model
        self.known: dict[str, int] = {}
        self.table = np.zeros((1024, len(model.languages)), dtype=np.float32)

    def _number(self, words: list[str]) -> np.ndarray:
        got = list(map(self.known.get, words))
        if None in got:
            if len(self.known) > WORDS:
                self.known.clear()
                got = [None] * len(words)
            for i, g in enumerate(got):
                if g is None:
                    w = words[i]
                    k = self.known.get(w)
                    if k is None:
                        k = self.known[w] = len(self.known)
                        if k >= len(self.table):
                            self.table = np.concatenate([self.table, np.zeros_like(self.table)])
                        self.table[k] = self.model.emission(w)
                    got[i] = k
        return np.array(got, dtype=np.int64)

    def mass(self, texts: list[str | None]) -> np.ndarray:
        """Sum of marginals by language of each text."""
        total = np.zeros((len(texts), len(self.model.languages)))
        words: list[str] = []
        owner, lengths = [], []
        for k, text in enumerate(texts):
            for line in (text or "").split("\n"):
                found = words_of(line)
                words += found
                full, rest = divmod(len(found), CHAIN)
                lengths += [CHAIN] * full + [rest] * (rest > 0)
                owner += [k] * (full + (rest > 0))
        if not words:
            return total
        numbers = self._number(words)
        owner, lengths = np.array(owner), np.array(lengths)
        begins = np.cumsum(lengths) - lengths
        order = np.argsort(lengths, kind="stable")
        size = max(1, 4096 * 64 // max(64, len(self.model.languages)))  # bounded memory with many languages
        for at in range(0, len(order), size):
            some = order[at : at + size]
            n = lengths[some]
            longest = int(n.max())
            step = np.arange(longest)
            live = step[None, :] < n[:, None]
            where = np.where(live, begins[some][:, None] + step[None, :], 0)
            m = marginals(self.table[numbers[where]], n, self.model.transitions)
            m[~live] = 0
            np.add.at(total, owner[some], m.sum(axis=1, dtype=np.float64))
        return total

    def words(self, text: str) -> list[tuple[str, str]]:
        """Each word with its most probable language."""
        out = []
        for line in text.split("\n"):
            for chain in _chains(words_of(line)):
                numbers = self._number(chain)
                scores = self.table[numbers][None]
                m = marginals(scores, np.array([len(chain)]), self.model.transitions)[0]
                out += [(w, self.model.languages[k]) for w, k in zip(chain, m.argmax(axis=1))]
        return out

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        mass = self.mass(texts)
        total = mass.sum(axis=1)
        best = mass.argmax(axis=1)
        share = np.where(total > 0, mass[np.arange(len(mass)), best] / np.maximum(total, 1e-300), 0.0)
        names = [self.model.languages[b] if t > 0 else UNKNOWN for b, t in zip(best.tolist(), total.tolist())]
        return names, np.clip(share, 0.0, 1.0).tolist()


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def has_letter(text: Column) -> Column:
    """Whether prediction finds a word; Java's names for the characters of ``_WORD``."""
    return F.coalesce(text.rlike(r"[\p{L}\p{Nl}\p{No}]"), F.lit(False))


def fit(docs: DataFrame, per_language: int = SAMPLE_PER_LANGUAGE) -> Model:
    """Train on the bounded sample of labelled rows (doc_id, text, lang) that are not held out."""
    labelled = docs.select("doc_id", "text", "lang").where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    sizes = labelled.groupBy("lang").count().collect()  # one row a language
    if not sizes:
        return Model([], np.zeros(((1 << BITS), 0), np.float32), np.zeros((0, 0), np.float32), {})
    below = docs.sparkSession.createDataFrame([(r["lang"], int(min(1.0, per_language / r["count"]) * (1 << 30))) for r in sizes], "lang string, below long")
    hashed = labelled.withColumn("_text_hash", F.xxhash64("text")).withColumn("_draw", F.pmod(F.xxhash64("doc_id", "_text_hash", F.lit(101)), F.lit(1 << 30)))
    drawn = hashed.join(F.broadcast(below), "lang").where(F.col("_draw") < F.col("below"))
    once = drawn.groupBy("_draw", "lang", "doc_id", "_text_hash").agg(F.first(F.substring("text", 1, SAMPLE_CHARS)).alias("text"))
    rows = once.orderBy("_draw", "lang", "doc_id", "_text_hash").limit(3 * per_language * len(sizes)).collect()
    return train([(r.text, r.lang) for r in rows])


_labellers: dict[int, Labeller] = {}


def _labeller(raw: bytes) -> Labeller:
    key = zlib.crc32(raw)
    if key not in _labellers:
        _labellers.clear()
        _labellers[key] = Labeller(pickle.loads(raw))
    return _labellers[key]


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, lang_pred and score of every whole text."""
    raw = docs.sparkSession.sparkContext.broadcast(pickle.dumps(model))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        labeller = _labeller(raw.value)
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                names, scores = labeller.predict(part.column("text").to_pylist())
                yield pa.RecordBatch.from_arrays(
                    [*(part.column(c) for c in part.schema.names), pa.array(names, pa.string()), pa.array(scores, pa.float64())],
                    [*part.schema.names, "lang_pred", "score"],
                )

    carried = [c for c in docs.columns if c not in ("lang_pred", "score")]
    fields = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in carried)
    return docs.select(*carried).mapInArrow(trimmed(run), fields + ", lang_pred string, score double")


def identify(docs: DataFrame) -> DataFrame:
    """Fit on the labelled rows and predict every row: doc_id, held_out, lang_pred, score."""
    model = fit(docs)
    if not model.languages:
        return docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), F.lit(UNKNOWN).alias("lang_pred"), F.lit(0.0).alias("score"))
    predicted = predict(docs.select("doc_id", "text"), model)
    return predicted.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
