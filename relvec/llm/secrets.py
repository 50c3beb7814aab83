"""Secrets by two character Markov models.

One first-order model is trained on random strings, one on ordinary identifiers, both from labelled samples. In every
run of secret-like characters of a text the segment with the highest log-likelihood ratio of the two is scored, so that
a path or name joined to a secret does not outweigh it; the segment is widened to the letters and digits around it, and
what lies left and right of it is searched again. Counts are smoothed by adding ALPHA to each transition.

`labelled_samples` gives the default samples: seeded random strings over usual key alphabets, and the words of the
benchmark passages and of a bounded number of labelled documents (as written, upper case, joined by underscores or
camel case), plus digit runs, so that card, phone and id numbers count as ordinary. Any (text, secret) table can
take their place.

Defined cases: null and empty texts have no findings; a null doc_id stays null; repeated rows give repeated
findings; an empty table gives an empty result; other columns are ignored. Offsets count characters, end excluded.
"""

from __future__ import annotations

import random
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relvec.llm import textops as tx

MIN_LENGTH = 20
ALPHA = 0.5
#: Bounds on the labelled documents and the benchmark passages, both clean, whose words join the ordinary sample.
MAX_LABELLED, MAX_PASSAGES = 1000, 1000
#: Lengths tried for the shortest run scored; the least one with this held-out accuracy is taken.
SHORTEST, ACCURACY = 8, 0.95
REDACTED = "[SECRET]"
SCHEMA = "doc_id long, start int, end int, secret string, llr double"
_CLASSES = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789_-+/="
_CODE = np.full(256, len(_CLASSES), np.int64)
for _i, _c in enumerate(_CLASSES):
    _CODE[ord(_c)] = _i
_N = len(_CLASSES) + 1


@dataclass
class MarkovPair:
    """Log-likelihood ratios: of the first character and of each transition; the cut is per segment; runs under `least` are not scored."""

    first: np.ndarray
    step: np.ndarray
    threshold: float = 0.0
    least: int = MIN_LENGTH


def _counts(strings: list[str]) -> tuple[np.ndarray, np.ndarray]:
    first, step = np.full(_N, ALPHA), np.full((_N, _N), ALPHA)
    for s in strings:
        c = _CODE[np.frombuffer(s.encode("latin-1", "replace"), np.uint8)]
        if len(c):
            first[c[0]] += 1
            np.add.at(step, (c[:-1], c[1:]), 1)
    return np.log(first / first.sum()), np.log(step / step.sum(1, keepdims=True))


def fit(secret: list[str], ordinary: list[str]) -> MarkovPair:
    """Train on four fifths of each sample; the cut halves the gap of best segments seen on the rest, and is never below 0.
    The least length is the shortest at which the rest, cut to it, is told apart well enough."""
    hold = lambda x, k: [s for i, s in enumerate(x) if (i % 5 == 4) == k]
    f1, s1 = _counts(hold(secret, False))
    f0, s0 = _counts(hold(ordinary, False))
    pair = MarkovPair(f1 - f0, s1 - s0)
    good, bad = hold(secret, True), hold(ordinary, True)
    if good and bad:
        pair.threshold = max(0.0, float(np.quantile(best_scores(pair, bad), 0.9999) + np.quantile(best_scores(pair, good), 0.01)) / 2)
        for n in range(MIN_LENGTH - 1, SHORTEST - 1, -1):
            found = np.mean(best_scores(pair, [s[:n] for s in good]) > pair.threshold)
            passed = np.mean(best_scores(pair, [s[:n] for s in bad]) <= pair.threshold)
            if (found + passed) / 2 < ACCURACY:
                break
            pair.least = n
    return pair


def best_segment(pair: MarkovPair, text: str) -> tuple[int, int, float]:
    """The segment (start, end, score) of highest log-likelihood ratio, in one pass over running sums; text is not empty."""
    c = _CODE[np.frombuffer(text.encode("latin-1", "replace"), np.uint8)]
    sums = np.concatenate([[0.0], np.cumsum(pair.step[c[:-1], c[1:]])])
    gain = pair.first[c] - sums
    total = sums + np.maximum.accumulate(gain)
    end = int(np.argmax(total))
    return int(np.argmax(gain[: end + 1])), end + 1, float(total[end])


def best_scores(pair: MarkovPair, strings: list[str]) -> np.ndarray:
    return np.array([best_segment(pair, s)[2] if s else 0.0 for s in strings])


def bounds(pair: MarkovPair, strings: list[str]) -> np.ndarray:
    """No segment of a string scores above this: its rises alone, after the best first character."""
    high = MarkovPair(np.full(_N, pair.first.max()), np.maximum(pair.step, 0))
    return score(high, strings)


def segments(pair: MarkovPair, run: str, at: int = 0) -> list[tuple[int, int, float]]:
    """Segments of a run over the threshold, widened to whole groups of letters and digits, in order; `at` is added to offsets."""
    out, todo = [], [(0, len(run))]
    while todo:
        a, z = todo.pop()
        if z - a < pair.least:
            continue
        i, j, s = best_segment(pair, run[a:z])
        if s <= pair.threshold:
            continue
        i, j = a + i, a + j
        while i > a and run[i - 1].isalnum() and run[i].isalnum():
            i -= 1
        while j < z and run[j].isalnum() and run[j - 1].isalnum():
            j += 1
        while j < z and run[j] == "=":
            j += 1
        out.append((at + i, at + j, s))
        todo += [(a, i), (j, z)]
    return sorted(out)


def score(pair: MarkovPair, strings: list[str]) -> np.ndarray:
    """Log-likelihood ratio of each string, random against ordinary."""
    if not strings:
        return np.zeros(0)
    raw = [s.encode("latin-1", "replace") for s in strings]
    lengths = np.array([len(r) for r in raw])
    c = _CODE[np.frombuffer(b"".join(raw), np.uint8)]
    ends = np.cumsum(lengths)
    starts = ends - lengths
    steps = np.zeros(len(c))
    steps[1:] = pair.step[c[:-1], c[1:]]
    live = lengths > 0
    steps[starts[live]] = pair.first[c[starts[live]]]
    total = np.concatenate([[0.0], np.cumsum(steps)])
    return total[ends] - total[starts]


def random_strings(n: int = 4000, seed: int = 7) -> list[str]:
    rng = random.Random(seed)
    hexa, b62 = "0123456789abcdef", _CLASSES[:62]
    kinds = [hexa, hexa, hexa.upper(), b62, b62 + "+/", b62 + "-_", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", _CLASSES[26:62], _CLASSES[:26] + "0123456789"]
    return ["".join(rng.choices(kinds[i % len(kinds)], k=rng.choice((20, 24, 32, 36, 40, 48, 64)))) for i in range(n)]


def ordinary_strings(texts: list[str], n: int = 12000, seed: int = 11) -> list[str]:
    """Identifiers built from the words of the texts; every one is at least MIN_LENGTH long, like the runs scored."""
    rng = random.Random(seed)
    words = sorted({w for t in texts for w in re.findall(r"[A-Za-z]+", t or "") if len(w) > 1}) or ["identifier", "value", "name"]
    out: list[str] = []
    for i in range(n):
        kind, parts = i % 8, []
        while sum(map(len, parts)) < MIN_LENGTH:
            parts.append(rng.choice(words))
        if kind == 0:
            s = "".join(p.title() for p in parts)
        elif kind == 1:
            s = "_".join(p.lower() for p in parts)
        elif kind == 2:
            s = "-".join(p.lower() for p in parts)
        elif kind == 3:
            s = "_".join(p.upper() for p in parts)
        elif kind == 4:
            s = "".join(rng.choices("0123456789", k=rng.randint(20, 30)))
        elif kind == 5:
            s = "/".join(parts) + f"/{rng.randint(0, 9999)}"
        elif kind == 6:
            s = rng.choice("-=_") * rng.randint(20, 60)
        else:
            s = "".join(parts)
        out.append(s)
    return out


def labelled_samples(docs: DataFrame, labels: DataFrame, benchmark: DataFrame, max_labelled: int = MAX_LABELLED, max_passages: int = MAX_PASSAGES) -> tuple[list[str], list[str]]:
    """Random and ordinary strings. Words come from at most max_passages benchmark passages and max_labelled documents of good quality, chosen by hash."""
    ids = labels.where("doc_id is not null and quality = 1").select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labelled)
    rows = docs.select("doc_id", "text").where("text is not null").join(F.broadcast(ids), "doc_id").select("text").distinct().collect()
    passages = benchmark.select("text").where("text is not null").distinct().orderBy(F.xxhash64("text"), "text").limit(max_passages).collect()
    texts = sorted(r.text for r in rows) + sorted(r.text for r in passages)
    return random_strings(), ordinary_strings(texts)


def train(samples: tuple[list[str], list[str]]) -> MarkovPair:
    return fit(*samples)


def find(pair: MarkovPair, texts: list[str]) -> list[list[tuple[int, int, float]]]:
    """Spans over the threshold in each text."""
    run = re.compile(r"[A-Za-z0-9_\-+/=]{%d,}" % pair.least)
    spots = [(i, m.start(), m.group()) for i, t in enumerate(texts) for m in run.finditer(t)]
    out: list[list[tuple[int, int, float]]] = [[] for _ in texts]
    for (i, a, r), most in zip(spots, bounds(pair, [x[2] for x in spots]), strict=True):
        if most > pair.threshold:
            out[i] += segments(pair, r, a)
    return out


def scan(docs: DataFrame, pair: MarkovPair) -> DataFrame:
    """One row for each secret found."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tx.pieces(batch, "text"):
                texts = tx.text_column(part, "text").to_pylist()
                ids = part.column("doc_id").to_pylist()
                rows = [(ids[i], a, b, texts[i][a:b], s) for i, spans in enumerate(find(pair, texts)) for a, b, s in spans]
                cols = list(zip(*rows, strict=True)) or [[]] * 5
                kinds = (pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.float64())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["doc_id", "start", "end", "secret", "llr"])

    return tx.map_arrow(docs.select("doc_id", "text"), run, SCHEMA)


def redact(docs: DataFrame, pair: MarkovPair) -> DataFrame:
    """The documents, all columns, with every secret in text replaced and n_chars (where present) brought up to date."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tx.pieces(batch, "text"):
                texts = part.column("text").to_pylist()
                hits = find(pair, [t or "" for t in texts])
                counts = part.column("n_chars").to_pylist() if "n_chars" in part.schema.names else None
                for i, spans in enumerate(hits):
                    for a, b, _ in reversed(spans):
                        texts[i] = texts[i][:a] + REDACTED + texts[i][b:]
                    if spans and counts is not None:
                        counts[i] = len(texts[i])
                new = {"text": pa.array(texts, part.schema.field("text").type)}
                if counts is not None:
                    new["n_chars"] = pa.array(counts, part.schema.field("n_chars").type)
                yield pa.RecordBatch.from_arrays([new.get(n, part.column(i)) for i, n in enumerate(part.schema.names)], schema=part.schema)

    return tx.map_arrow(docs, run, docs.schema)
