"""Toxic spans by a two-state linear-chain conditional random field.

A word is the token. Emissions are hashed features of its normal form (whole word, byte prefixes and
suffixes, digits); two states with transition weights let neighbouring toxic words support each other.
Training takes labelled tokens. The tables only label documents, so `labelled_tokens` derives token
labels first: in a document labelled toxic, words that go with toxic documents beyond chance are toxic;
every word of a document labelled clean is clean.

Forward-backward runs over all words of a batch at once, in odds form. The influence of a neighbour shrinks
at every step by at least tanh(|kappa|/4), kappa being the transition interaction; so blocks of the word
sequence are run side by side, each after a warm-up long enough for an error below 1e-12.

Defined cases: null or empty text scores 0 and has no spans; a null doc_id stays null; repeated rows are scored
alike; an empty table gives an empty result; other columns are ignored. Without both kinds of labels the model
has no toxic words and rejects nothing.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relvec.llm import textops as tx

BITS = 18
#: Bound on the labelled documents that training takes of each class (a sample by hash of doc_id).
MAX_TOXIC, MAX_CLEAN = 1000, 3000
#: Exponents tried for the marginals in the document score.
SHARP = (1.0, 2.0, 3.0, 4.0)
SCHEMA = "doc_id long, score double, toxic_words long, rejected boolean, spans array<struct<start:int,end:int,p:double>>"


@dataclass
class CrfModel:
    weights: np.ndarray = field(default_factory=lambda: np.zeros(1 << BITS, np.float32))
    bias: float = -40.0
    start: float = 0.0
    trans: np.ndarray = field(default_factory=lambda: np.zeros((2, 2)))
    threshold: float = 0.5
    span_threshold: float = 0.5
    sharp: float = 1.0


def features(distinct: pa.Array) -> np.ndarray:
    """Feature indices of each distinct word; column 0 is the word itself."""
    norm = tx.normal_form(distinct)
    head, n = tx.byte_matrix(norm, 8)
    tail, _ = tx.byte_matrix(norm, 8, from_end=True)
    pre = tx.rolling(head, n, (4, 6, 8))
    suf = tx.rolling(tail, n, (4, 6))
    digits = np.asarray(pc.match_substring_regex(norm, "[0-9]"), bool)
    cols = [tx.word_hash(norm)] + [pre[k] for k in (4, 6, 8)] + [suf[k] for k in (4, 6)] + [digits.astype(np.uint64)]
    salted = [tx.mix(c ^ np.uint64(0xA5A5 * (i + 1))) >> np.uint64(64 - BITS) for i, c in enumerate(cols)]
    return np.stack(salted, axis=1).astype(np.int64)


def emission(model: CrfModel, feats: np.ndarray) -> np.ndarray:
    return np.clip(model.weights[feats].sum(axis=1, dtype=np.float64) + model.bias, -40.0, 40.0)


def _scan(odds: np.ndarray, first: np.ndarray, init: float, t: np.ndarray, back: bool) -> np.ndarray:
    """Forward odds alpha1/alpha0, or backward odds beta1/beta0 (back), for the whole flat sequence."""
    n = len(odds)
    if n == 0:
        return odds
    e = np.exp(t)
    kappa = abs(t[0, 0] + t[1, 1] - t[0, 1] - t[1, 0])
    shrink = math.tanh(kappa / 4)
    warm = 0 if shrink < 1e-15 else min(n, int(math.ceil(math.log(1e-14) / math.log(min(shrink, 0.999)))) + 1)
    block = max(256, warm)
    blocks = -(-n // block)
    if back:
        odds, first = odds[::-1], first[::-1]
    pad = blocks * block - n
    o = np.concatenate([np.ones(warm), odds, np.ones(pad)])
    f = np.concatenate([np.ones(warm, bool), first, np.ones(pad, bool)])
    view = lambda x: np.lib.stride_tricks.sliding_window_view(x, warm + block)[::block]
    o, f = view(o), view(f)
    out = np.empty((blocks, block))
    if back:
        # first marks the last word of a document here; state: beta odds at the current word
        r, prev = np.ones(blocks), np.ones(blocks)
        for i in range(warm + block):
            c = r * prev
            r = np.where(f[:, i], 1.0, (e[1, 0] + e[1, 1] * c) / (e[0, 0] + e[0, 1] * c))
            prev = o[:, i]
            if i >= warm:
                out[:, i - warm] = r
    else:
        r = np.ones(blocks)
        for i in range(warm + block):
            r = o[:, i] * np.where(f[:, i], init, (e[0, 1] + e[1, 1] * r) / (e[0, 0] + e[1, 0] * r))
            if i >= warm:
                out[:, i - warm] = r
    flat = out.reshape(-1)[:n]
    return flat[::-1] if back else flat


def marginals(model: CrfModel, delta: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """P(toxic) of every word, and the forward and backward odds, for documents laid end to end."""
    n = len(delta)
    first, last = np.zeros(n, bool), np.zeros(n, bool)
    real = offsets[:-1][np.diff(offsets) > 0]
    first[real] = True
    last[offsets[1:][np.diff(offsets) > 0] - 1] = True
    odds = np.exp(delta)
    a = _scan(odds, first, math.exp(model.start), model.trans, False)
    b = _scan(odds, last, 1.0, model.trans, True)
    z = a * b
    return z / (1.0 + z), a, b


def tag(model: CrfModel, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """P(toxic) of every word of a run of texts, and row offsets into them. The empty word that stands for an empty text, or
    for white space at an end, is never toxic."""
    offsets, codes, distinct = tx.words(texts)
    p, _, _ = marginals(model, emission(model, features(distinct))[codes], offsets)
    return np.where(np.asarray(pc.binary_length(distinct))[codes] > 0, p, 0.0), offsets


def doc_scores(p: np.ndarray, offsets: np.ndarray, sharp: float) -> np.ndarray:
    """Chance that some word is toxic, each counting with the `sharp`-th power of its marginal. The power, calibrated on
    documents kept from training, weighs down the background, which else adds up over a long clean text; none is left out."""
    keep = np.concatenate([[0.0], np.cumsum(np.log1p(-np.clip(p, 0, 1 - 1e-12) ** sharp))])
    return 1.0 - np.exp(keep[offsets[1:]] - keep[offsets[:-1]])


def labelled_tokens(codes: np.ndarray, offsets: np.ndarray, toxic: np.ndarray, size: int) -> np.ndarray:
    """0/1 for each word. A word type is toxic if its share among toxic documents exceeds that of documents by a
    log-likelihood ratio that no type of the sample should reach by chance. What is counted are distinct contexts
    (word before, word, word after), so that copies of a document count once."""
    doc = np.repeat(np.arange(len(toxic)), np.diff(offsets))
    before, after = np.roll(codes, 1).astype(np.uint64), np.roll(codes, -1).astype(np.uint64)
    context = tx.mix(before * np.uint64(0x9E3779B1) + tx.mix(codes.astype(np.uint64)) + tx.mix(after ^ np.uint64(77)))
    counts = []
    for side in (toxic[doc], ~toxic[doc]):
        _, at = np.unique(context[side], return_index=True)
        counts.append(np.bincount(codes[side][at], minlength=size).astype(float))
    pos, neg = counts
    share = pos.sum() / max(1.0, pos.sum() + neg.sum())
    seen = pos + neg
    part = lambda k, e: np.where(k > 0, 2 * k * np.log(np.maximum(k, 1e-9) / np.maximum(e, 1e-9)), 0.0)
    g = part(pos, seen * share) + part(neg, seen * (1 - share))
    bad = (g > 2 * math.log(max(10, int((seen >= 3).sum())))) & (pos > 2 * seen * share) & (pos >= 3) & (neg < 0.25 * pos)
    return (bad[codes] & toxic[doc]).astype(np.int8)


def fit(texts: list[str], toxic: list[int], rounds: int = 40, l2: float = 0.05) -> CrfModel:
    """Maximum conditional likelihood by Adam on two thirds of the distinct texts; the rest set the document
    threshold (best F1)."""
    seen: dict[str, int] = {}
    for t, y in zip(texts, toxic, strict=True):
        if t:
            seen.setdefault(t, int(y or 0))
    everything, marks = list(seen), np.array(list(seen.values()), dtype=bool)
    model = CrfModel()
    if not len(marks) or marks.all() or not marks.any():
        return model
    held = np.arange(len(marks)) % 3 == 2
    if not marks[~held].any():
        held[:] = False
    y = marks[~held]
    offsets, raw, distinct = tx.words(pa.array([t for t, h in zip(everything, held, strict=True) if not h], pa.string()))
    norm = tx.normal_form(distinct).dictionary_encode()
    codes, types = np.asarray(norm.indices)[raw], norm.dictionary
    tags = labelled_tokens(codes, offsets, y, len(types))
    if not tags.any():
        return model
    feats = features(types)
    n = len(codes)
    last = np.zeros(n, bool)
    last[offsets[1:][np.diff(offsets) > 0] - 1] = True
    first = np.zeros(n, bool)
    first[offsets[:-1][np.diff(offsets) > 0]] = True
    inner = np.flatnonzero(~last)
    gold = np.zeros((2, 2))
    np.add.at(gold, (tags[inner], tags[inner + 1]), 1)
    gold_types = np.bincount(codes, weights=tags, minlength=len(types))
    flat, width = feats.ravel(), feats.shape[1]
    model.bias = math.log((tags.sum() + 1) / (n + 1))
    par = np.zeros((1 << BITS) + 6)
    par[-6] = model.bias
    m, v = np.zeros_like(par), np.zeros_like(par)
    for step in range(1, rounds + 1):
        model.weights, model.bias, model.start, model.trans = par[:-6], par[-6], par[-5], par[-4:].reshape(2, 2)
        p, a, b = marginals(model, emission(model, feats)[codes], offsets)
        got = np.bincount(codes, weights=p, minlength=len(types))
        diff = got - gold_types
        grad = np.empty_like(par)
        grad[:-6] = np.bincount(flat, weights=np.repeat(diff, width), minlength=1 << BITS)
        grad[-6] = diff.sum()
        grad[-5] = (p[first] - tags[first]).sum()
        aa, bb = a[inner], b[inner + 1] * np.exp(emission(model, feats)[codes[inner + 1]])
        e = np.exp(model.trans)
        cells = np.stack([np.full(len(aa), e[0, 0]), e[0, 1] * bb, e[1, 0] * aa, e[1, 1] * aa * bb])
        grad[-4:] = (cells / cells.sum(0)).sum(1) - gold.ravel()
        grad = grad + l2 * par
        grad[-4:] += 1.0 * par[-4:]
        m = 0.9 * m + 0.1 * grad
        v = 0.99 * v + 0.01 * grad * grad
        par = par - 0.3 * (1 - step / (rounds + 1)) * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
    model.weights = par[:-6].astype(np.float32)
    model.bias, model.start, model.trans = float(par[-6]), float(par[-5]), par[-4:].reshape(2, 2).copy()
    tried_on = held if held.any() and marks[held].any() else ~held
    y = marks[tried_on]
    p, offsets = tag(model, pa.array([t for t, h in zip(everything, tried_on, strict=True) if h], pa.string()))
    # of equally good powers the highest: it leaves the most room for longer texts than these
    tried = {e: best_threshold(doc_scores(p, offsets, e), y) for e in SHARP}
    model.sharp = max(SHARP, key=lambda e: (tried[e][1], e))
    model.threshold = tried[model.sharp][0]
    return model


def best_threshold(scores: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """The cut of best F1, at least 0.5 and halfway to the next lower score, and the F1 that it reaches."""
    order = np.argsort(-scores, kind="stable")
    s, hit = scores[order], y[order]
    tp = np.cumsum(hit)
    f1 = 2 * tp / (np.arange(1, len(s) + 1) + max(1, y.sum()))
    f1[np.append(s[1:] == s[:-1], False)] = -1
    k = int(np.flatnonzero(f1 >= f1.max() - 1e-12)[-1])  # of equal cuts the lowest
    low = s[k + 1] if k + 1 < len(s) else 0.0
    cut = float(max(0.5, (s[k] + low) / 2))
    got = s >= cut
    return cut, float(2 * (got & hit).sum() / max(1, got.sum() + y.sum()))


def train(docs: DataFrame, labels: DataFrame, max_toxic: int = MAX_TOXIC, max_clean: int = MAX_CLEAN) -> CrfModel:
    """Fit on at most max_toxic + max_clean labelled documents, chosen by hash of doc_id."""
    lab = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("y"))
    h = F.xxhash64("doc_id")
    chosen = None
    for y, most in ((1, max_toxic), (0, max_clean)):
        part = lab.where(F.col("y") == y).orderBy(h, "doc_id").limit(most)
        chosen = part if chosen is None else chosen.unionByName(part)
    ids = chosen.collect()  # bounded by max_toxic + max_clean
    spark = docs.sparkSession
    if not ids:
        return CrfModel()
    small = F.broadcast(spark.createDataFrame(ids, "doc_id long, y int"))
    rows = docs.select("doc_id", "text").where("text is not null").join(small, "doc_id").select("doc_id", "text", "y").collect()
    rows.sort(key=lambda r: (r.doc_id, r.text))
    return fit([r.text for r in rows], [r.y for r in rows])


_WORD = re.compile(r"\S+")


def _edges(word: str) -> tuple[int, int]:
    """Offsets of the word without the punctuation at its ends."""
    left = len(word) - len(word.lstrip(tx.PUNCT))
    return left, len(word.rstrip(tx.PUNCT))


def score_texts(model: CrfModel, texts: pa.Array) -> tuple[np.ndarray, list[list[tuple[int, int, float]]]]:
    """Document scores and toxic spans (character offsets, end excluded) of a run of texts."""
    p, offsets = tag(model, texts)
    scores = doc_scores(p, offsets, model.sharp)
    spans: list[list[tuple[int, int, float]]] = [[] for _ in range(len(texts))]
    hot = np.flatnonzero(p > model.span_threshold)
    docs = np.searchsorted(offsets, hot, side="right") - 1
    for d in np.unique(docs):
        wanted = dict(zip(hot[docs == d] - offsets[d], p[hot[docs == d]], strict=True))
        text = texts[d].as_py()
        # Arrow yields an empty first word where a text starts with white space
        at = 1 if text[:1].isspace() else 0
        for i, m in enumerate(_WORD.finditer(text), at):
            if i in wanted:
                left, right = _edges(m.group())
                spans[d].append((m.start() + left, m.start() + max(right, left + 1), float(wanted[i])))
    return scores, spans


def score_documents(docs: DataFrame, model: CrfModel) -> DataFrame:
    """One row for each document: score, toxic word count, decision and offending offsets."""
    arrow = pa.schema(
        [("doc_id", pa.int64()), ("score", pa.float64()), ("toxic_words", pa.int64()), ("rejected", pa.bool_()),
         ("spans", pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("p", pa.float64())])))]
    )
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            for part in tx.pieces(batch, "text", 1 << 20):
                scores, spans = score_texts(m, tx.text_column(part, "text"))
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").cast(pa.int64()), pa.array(scores), pa.array([len(s) for s in spans], pa.int64()), pa.array(scores >= m.threshold),
                     pa.array([[{"start": a, "end": b, "p": q} for a, b, q in s] for s in spans], arrow.field("spans").type)],
                    schema=arrow,
                )

    return tx.map_arrow(docs.select("doc_id", "text"), run, SCHEMA)


def toxic_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that the trained model rejects, with their offending offsets."""
    return score_documents(docs, train(docs, labels)).where("rejected").drop("rejected")


def drop_toxic(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """All columns of the documents that the model does not reject; the decision is taken row by row, with no join."""
    model = train(docs, labels)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            for part in tx.pieces(batch, "text", 1 << 20):
                p, offsets = tag(m, tx.text_column(part, "text"))
                yield part.filter(pa.array(doc_scores(p, offsets, m.sharp) < m.threshold))

    return tx.map_arrow(docs, run, docs.schema)
