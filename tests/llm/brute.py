"""Plain restatements of the text operators, one row at a time."""

import itertools
import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from relvec.llm import bpe, mixing, secrets, simhash, toxicity
from relvec.llm import textops as tx

M64 = 1 << 64


def finish(h):
    """splitmix64's last steps."""
    h ^= h >> 30
    h = h * 0xBF58476D1CE4E5B9 % M64
    h ^= h >> 27
    h = h * 0x94D049BB133111EB % M64
    return h ^ h >> 31


def word_hash(word):
    raw, power, total = word.encode(), 1, 0
    for b in raw:
        total = (total + finish((b + 1) * 0x9E3779B97F4A7C15 % M64) * power) % M64
        power = power * 0x9E3779B97F4A7C15 % M64
    return finish(total ^ finish(len(raw)))


def fingerprint(text):
    """The bits of a document's signature, and its words; None without words."""
    words = {w.lower().strip(tx.PUNCT) for w in (text or "").split()} - {""}
    if not words:
        return None, words
    total = np.zeros(simhash.TABLES * simhash.BITS, np.int64)
    for w in words:
        h = word_hash(w) | 1
        raw = b"".join(finish((h + 0x9E3779B97F4A7C15 * (i + 1)) % M64).to_bytes(8, "little") for i in range(simhash.TABLES // 2))
        total += (np.unpackbits(np.frombuffer(raw, np.uint8)).astype(np.int64) * 2 - 1) * {1: 1, 2: 1, 3: 2}.get(len(w), 8)
    return total > 0, words


def near_duplicates(rows):
    """{doc_id: kept doc_id} of (doc_id, text) rows with distinct ids: pairs by comparing all, groups by spreading labels."""
    prints = {i: fingerprint(t) for i, t in rows}
    prints = {i: p for i, p in prints.items() if p[0] is not None}
    first = {}
    for i in sorted(prints):
        first.setdefault(frozenset(prints[i][1]), i)
    rep = {i: first[frozenset(p[1])] for i, p in prints.items()}
    bits = lambda a, b: (prints[a][0] ^ prints[b][0]).reshape(simhash.TABLES, -1).sum(1)
    edges = []
    for a, b in itertools.combinations(sorted(set(rep.values())), 2):
        d = bits(a, b)
        if d.min() <= simhash.RADIUS and d.sum() <= simhash.MAX_DISTANCE * d.size * simhash.BITS:
            edges.append((a, b))
    gone = {}
    while edges:
        label = {x: x for e in edges for x in e}
        moved = True
        while moved:
            moved = False
            for a, b in edges:
                low = min(label[a], label[b])
                moved |= label[a] != low or label[b] != low
                label[a] = label[b] = low
        far = set()
        for x, root in label.items():
            if x != root:
                if bits(x, root).sum() <= simhash.GROUP_DISTANCE * simhash.TABLES * simhash.BITS:
                    gone[x] = root
                else:
                    far.add(x)
        edges = [(a, b) for a, b in edges if a in far and b in far]
    return {i: gone.get(r, r) for i, r in rep.items() if gone.get(r, r) != i}


def duplicate_classes(rows):
    """{doc_id: (least doc_id of its class, links)} of (doc_id, text) rows with distinct ids, by comparing all pairs."""
    prints = {i: fingerprint(t) for i, t in rows}
    label, links = {i: i for i in prints}, dict.fromkeys(prints, 0)
    for a, b in itertools.combinations(sorted(i for i in prints if prints[i][0] is not None), 2):
        d = (prints[a][0] ^ prints[b][0]).reshape(simhash.TABLES, -1).sum(1)
        if prints[a][1] == prints[b][1] or d.min() <= simhash.RADIUS and d.sum() <= simhash.MAX_DISTANCE * d.size * simhash.BITS:
            links[a] += 1
            links[b] += 1
            low, high = sorted((label[a], label[b]))
            label = {i: low if c == high else c for i, c in label.items()} if low != high else label
    return {i: (label[i], links[i]) for i in prints}


def secret_spans(pair, text):
    """Every span over the threshold, by trying all segments of each run."""
    code = lambda s: [secrets._CODE[b] for b in s.encode("latin-1", "replace")]
    out = []

    def search(run, a, z, at):
        if z - a < pair.least:
            return
        c, best = code(run[a:z]), (-math.inf, 0, 0)
        for i in range(len(c)):
            score = pair.first[c[i]]
            for j in range(i, len(c)):
                if j > i:
                    score += pair.step[c[j - 1], c[j]]
                if score > best[0] + 1e-9:
                    best = (score, i, j + 1)
        if best[0] <= pair.threshold:
            return
        i, j = a + best[1], a + best[2]
        while i > a and run[i - 1].isalnum() and run[i].isalnum():
            i -= 1
        while j < z and run[j].isalnum() and run[j - 1].isalnum():
            j += 1
        while j < z and run[j] == "=":
            j += 1
        out.append((at + i, at + j))
        search(run, a, i, at)
        search(run, j, z, at)

    for m in re.finditer(r"[A-Za-z0-9_\-+/=]+", text or ""):
        search(m.group(), 0, len(m.group()), m.start())
    return sorted(out)


def redacted(pair, text):
    for a, b in reversed(secret_spans(pair, text)):
        text = text[:a] + secrets.REDACTED + text[b:]
    return text


def toxic_marginals(model, text):
    """P(toxic) of each word by the usual forward and backward sums, normalised word by word."""
    words = (text or "").split()
    if not words:
        return []
    feats = toxicity.features(pa.array(words))
    delta = [max(-40.0, min(40.0, sum(float(w) for w in model.weights[f]) + model.bias)) for f in feats]
    e, n = np.exp(model.trans), len(words)
    f, g = np.zeros((n, 2)), np.ones((n, 2))
    f[0] = [1, math.exp(model.start + delta[0])]
    f[0] /= f[0].sum()
    for i in range(1, n):
        f[i] = (f[i - 1] @ e) * [1, math.exp(delta[i])]
        f[i] /= f[i].sum()
    for i in range(n - 2, -1, -1):
        g[i] = e @ (g[i + 1] * [1, math.exp(delta[i + 1])])
        g[i] /= g[i].sum()
    p = (f * g)[:, 1] / (f * g).sum(1)
    return p.tolist()


def toxic_score(model, text):
    clean = 1.0
    for p in toxic_marginals(model, text):
        clean *= 1 - p**model.sharp
    return 1 - clean


def mixed_pieces(spark, rows, block=mixing.BLOCK_TOKENS, per_shard=mixing.PER_SHARD, seed=mixing.SEED):
    """(doc_id, piece) of all drawn blocks, from rows with doc_id, text and source, ids distinct."""
    rows = [r for r in rows if r.doc_id is not None and r.text]
    ids = spark.createDataFrame([(r.doc_id,) for r in rows], "doc_id long")
    order = {r.doc_id: r.h for r in ids.select("doc_id", F.xxhash64(F.lit(seed), "doc_id").alias("h")).collect()}
    buckets = max(1, -(-len(rows) // mixing.BUCKET_DOCS))
    streams = {}
    for r in sorted(rows, key=lambda r: ((order[r.doc_id] >> 17) % buckets, order[r.doc_id], r.doc_id)):
        words = re.findall(r"[^ \t\n\v\f\r]+[ \t\n\v\f\r]*", r.text)
        lead = r.text[: len(r.text) - sum(map(len, words))]
        words = [lead + words[0], *words[1:]] if words else [lead]
        streams.setdefault(r.source, []).extend((r.doc_id, w) for w in words)
    sizes = spark.createDataFrame([(s, len(t), -(-len(t) // block)) for s, t in streams.items()], "source string, tokens long, blocks long")
    weights = {s: float(len(t)) ** 0.7 for s, t in streams.items()}
    shards = mixing.epoch_shards(sizes, weights, per_shard)
    live = sorted(streams, key=lambda s: (s is None, s or ""))
    p = np.array([weights[s] for s in live]) / sum(weights.values())
    begun, out = dict.fromkeys(live, 0), []
    for shard in range(shards):
        for s, c in zip(live, np.random.default_rng([seed, shard]).multinomial(per_shard, p)):
            n = -(-len(streams[s]) // block)
            for i in range(begun[s], begun[s] + c):
                epoch, place = divmod(i, n)
                b = int(mixing.permute(np.array([place]), np.array([n]), np.array([mixing.source_key(s, epoch, seed)]))[0])
                for doc, part in itertools.groupby(streams[s][b * block : (b + 1) * block], key=lambda t: t[0]):
                    out.append((doc, "".join(w for _, w in part)))
            begun[s] += c
    return out


def tokens(text):
    return bpe.encode_piece(bpe.VOCABULARY, text.encode())
