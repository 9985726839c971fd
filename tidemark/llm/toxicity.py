"""Toxicity: a convolutional text classifier over hashed words, trained in numpy.

Words (A-Z in lower case, cut like licence words) and their first bytes are hashed into BUCKETS embeddings; those of a word are added. Filters of WIDTHS words slide
over the text, each keeps its highest value, and a logistic unit weighs these. The first
coordinate of an embedding starts as the bucket's log odds among the training labels, the others at random; everything is then
trained by Adagrad. Scores are moved so that 0.5 is the point of best F1 on labelled rows that the weights did not see, and for
each language such a point is kept as its threshold.

Training takes at most TRAIN_ROWS labelled documents (those of lowest hash), never rows whose crc32(doc_id as text) mod 5 is 0,
and of these, in order of hash, whole texts of TRAIN_BYTES in all at most: one that does not fit is left out. Both bounds are parameters; the driver
holds that sample and nothing that grows with the tables.
Labels, languages, sources and ids are no inputs of a score. Scoring reads every whole text.

Defined results: a null text counts as empty and gets the score of a text without words; several labels of
one document count as toxic if one does, null labels as none; without labelled rows of both kinds every score is 0; repeated rows get equal scores;
an empty table gives no rows; a language with fewer than LEAST_POSITIVES toxic rows beside the weights' sample keeps 0.5 as its threshold; other columns pass
through, but for those named like an output, which are replaced.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.llm.common import documents, in_workers, remove, schema_plus, slices, stored, table, texts_of, written
from tidemark.llm.licenses import words

BUCKETS, DIM, FILTERS, WIDTHS = 1 << 17, 8, 8, (1, 2, 3)
BEGINNINGS = (4, 6)
TRAIN_ROWS, TRAIN_BYTES, FOLDS, SEED = 8000, 64 << 20, 5, 17
LEAST_POSITIVES = 10
_PAD = BUCKETS  # the embedding of no word stays zero


def fold(doc: Column) -> Column:
    return F.crc32(doc.cast("string").cast("binary")) % FOLDS


_GAP = [None] * max(WIDTHS)


def _bucket(digests: Iterator[int], n: int) -> np.ndarray:
    return (np.fromiter(digests, np.uint32, n) & np.uint32(BUCKETS - 1)).astype(np.int32)


def word_ids(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of all texts' words, each text followed by padding, a row for words and one for each beginning; where each text starts)."""
    flat, starts = [], []
    for t in texts:
        starts.append(len(flat))
        flat += words(t)
        flat += _GAP
    gaps = np.fromiter((w is None for w in flat), bool, len(flat))
    own = [w for w in flat if w is not None]
    out = np.full((1 + len(BEGINNINGS), len(flat)), _PAD, np.int32)
    out[0, ~gaps] = _bucket(map(zlib.crc32, own), len(own))
    for row, size in enumerate(BEGINNINGS, 1):  # each length starts its hash at another value
        out[row, ~gaps] = _bucket(map(zlib.crc32, [w[:size] for w in own], repeat(size)), len(own))
    return out, np.asarray(starts, np.int64)


class Net:
    def __init__(self, seed: int = SEED):
        rng = np.random.default_rng(seed)
        self.embed = rng.normal(0, 0.1, (BUCKETS + 1, DIM)).astype(np.float32)
        self.embed[_PAD] = 0
        self.filters = {w: rng.normal(0, 0.3, (w, DIM, FILTERS)).astype(np.float32) for w in WIDTHS}
        for f in self.filters.values():
            f[:, 0, :] = np.abs(f[:, 0, :]) + 0.5
        self.shift = {w: np.zeros(FILTERS, np.float32) for w in WIDTHS}
        self.out, self.bias = np.full(len(WIDTHS) * FILTERS, 0.1, np.float32), np.float32(-1)
        self.scale, self.move, self.thresholds, self.usable = 1.0, 0.0, {}, False

    def tables(self) -> dict[int, list[np.ndarray]]:
        """Each embedding through each row of each filter: a convolution is then a sum of look-ups."""
        return {w: [self.embed @ self.filters[w][k] for k in range(w)] for w in WIDTHS}

    def pooled(self, ids: np.ndarray, starts: np.ndarray, tables=None) -> np.ndarray:
        """(texts, features): the highest value of each filter in each text."""
        tables, out = tables or self.tables(), []
        for w in WIDTHS:
            n = ids.shape[1] - w + 1
            c = tables[w][0][ids[0, :n]]
            for k in range(w):
                for row in range(k == 0, len(ids)):
                    c += tables[w][k][ids[row, k : n + k]]
            # Windows that would reach from a text's padding into the next text are none.
            for k in range(1, w):
                c[starts[1:] - k] = -np.inf
            out.append(np.maximum(np.maximum.reduceat(c, starts, axis=0) + self.shift[w], 0))
        return np.concatenate(out, axis=1)

    def logits(self, ids, starts, tables=None) -> np.ndarray:
        return self.pooled(ids, starts, tables) @ self.out + self.bias

    def scores(self, texts: list[str], tables=None) -> np.ndarray:
        if not self.usable:
            return np.zeros(len(texts))
        out = []
        for i in range(0, len(texts), 256):
            ids, starts = word_ids(texts[i : i + 256])
            out.append(1 / (1 + np.exp(-np.clip(self.scale * (self.logits(ids, starts, tables).astype(np.float64) + self.move), -30, 30))))
        return np.round(np.concatenate(out), 9) if out else np.zeros(0)


def _ahead(logits: np.ndarray, labels: np.ndarray) -> float:
    """The point between two values that has the best F1; of equal ones the middle one."""
    order = np.argsort(-logits, kind="stable")
    hits = np.cumsum(labels[order])
    f1 = 2 * hits / (np.arange(1, len(order) + 1) + labels.sum())
    best = np.flatnonzero(f1 == f1.max())
    i = int(best[len(best) // 2])
    following = logits[order[i + 1]] if i + 1 < len(order) else logits[order[i]] - 2
    return float((logits[order[i]] + following) / 2)


def train(texts: list[str], labels: np.ndarray, langs: list[str | None], rounds: int = 6, batch: int = 64, least_steps: int = 800, rate: float = 0.1, seed: int = SEED) -> Net:
    net, rng = Net(seed), np.random.default_rng(seed)
    labels = np.asarray(labels, np.float32)
    if not len(labels) or labels.min() == labels.max():
        return net
    net.usable = True
    coded = [word_ids([t])[0] for t in texts]
    # One in five of these rows chooses thresholds and teaches no weights.
    held = np.arange(len(coded)) % 5 == 4
    learn = np.flatnonzero(~held)
    if labels[learn].min() == labels[learn].max():
        learn, held = np.arange(len(coded)), np.ones(len(coded), bool)
    yes, no = np.zeros(BUCKETS + 1), np.zeros(BUCKETS + 1)
    for i in learn:
        (yes if labels[i] else no)[np.unique(coded[i])] += 1
    odds = np.log((yes + 0.1) / (labels[learn].sum() + 1)) - np.log((no + 0.1) / ((1 - labels[learn]).sum() + 1))
    seen = np.minimum(1, (yes + no) / 5)  # a bucket seen a few times says little
    net.embed[:, 0] = np.clip(odds * seen, -3, 5)
    net.embed[_PAD] = 0
    squares = {"embed": np.full(net.embed.shape, 1e-2, np.float32), "out": np.full(net.out.shape, 1e-2, np.float32), "bias": 1e-2}
    squares |= {w: np.full(net.filters[w].shape, 1e-2, np.float32) for w in WIDTHS} | {(w, "s"): np.full(FILTERS, 1e-2, np.float32) for w in WIDTHS}
    steps = max(least_steps, rounds * len(learn) // batch)
    order = np.concatenate([rng.permutation(learn) for _ in range(1 + steps * batch // len(learn))])
    for at in range(steps):
        rows = order[at * batch : (at + 1) * batch]
        ids, starts = np.concatenate([coded[i] for i in rows], 1), np.cumsum([0, *[coded[i].shape[1] for i in rows[:-1]]])
        ends, features, peaks, length = [*starts[1:], ids.shape[1]], [], [], ids.shape[1]
        e = net.embed[ids].sum(0)
        for w in WIDTHS:
            n = length - w + 1
            c = sum(e[k : n + k] @ net.filters[w][k] for k in range(w))
            peak = np.stack([s + c[s : t - w + 1].argmax(0) for s, t in zip(starts, ends)])
            peaks.append(peak)
            features.append(np.maximum(np.take_along_axis(c, peak, 0) + net.shift[w], 0))
        h = np.concatenate(features, 1)
        p = 1 / (1 + np.exp(-np.clip(h @ net.out + net.bias, -30, 30)))
        g = ((p - labels[rows]) / len(rows)).astype(np.float32)
        step = lambda grad, sq: rate * grad / np.sqrt(sq)
        gh = g[:, None] * net.out[None, :] * (h > 0)
        go = h.T @ g + 1e-4 * net.out
        squares["out"] += go**2
        net.out -= step(go, squares["out"])
        gb = g.sum()
        squares["bias"] += gb**2
        net.bias -= step(gb, squares["bias"])
        for j, w in enumerate(WIDTHS):
            gw = gh[:, j * FILTERS : (j + 1) * FILTERS]
            gs = gw.sum(0)
            squares[w, "s"] += gs**2
            net.shift[w] -= step(gs, squares[w, "s"])
            gf = np.zeros_like(net.filters[w])
            for k in range(w):
                where = np.minimum(peaks[j] + k, length - 1)
                gf[k] = np.einsum("bfd,bf->df", e[where], gw)
                ge = gw[:, :, None] * net.filters[w][k].T[None, :, :]
                flat, ge = ids[:, where].ravel(), np.tile(ge.reshape(-1, DIM), (len(ids), 1))
                np.add.at(squares["embed"], flat, ge**2)
                move = step(ge, squares["embed"][flat])
                np.add.at(net.embed, flat, -move)
            squares[w] += gf**2
            net.filters[w] -= step(gf, squares[w])
        net.embed[_PAD] = 0
    own = np.flatnonzero(held)
    z = np.concatenate([net.logits(*word_ids([texts[i] for i in own[k : k + 256]])) for k in range(0, len(own), 256)]).astype(np.float64)
    y = labels[own]
    if y.min() < y.max():
        net.move = -_ahead(z, y)
    squash = lambda v: float(1 / (1 + np.exp(-np.clip(net.scale * (v + net.move), -30, 30))))
    for lang in sorted({langs[i] for i in own if langs[i] is not None}):
        mine = np.array([langs[i] == lang for i in own])
        # A language with few examples keeps the common point.
        net.thresholds[lang] = squash(_ahead(z[mine], y[mine])) if LEAST_POSITIVES <= y[mine].sum() < mine.sum() else 0.5
    return net


def training_rows(docs: DataFrame, labels: DataFrame, most: int = TRAIN_ROWS, most_bytes: int = TRAIN_BYTES) -> list:
    """At most `most` labelled documents outside the held-out fold, by hash, with `most_bytes` of text in all at most: the same at every run."""
    known = labels.select(F.col("doc_id"), "toxic").where((fold(F.col("doc_id")) != 0) & F.col("toxic").isNotNull())
    known = known.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    order = F.md5(F.col("doc_id").cast("string").cast("binary"))
    chosen = known.orderBy(order).limit(most)  # the documented bound of the sample
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), "lang").join(F.broadcast(chosen), "doc_id")
    # One row for each chosen id, however often it occurs.
    one = rows.groupBy("doc_id").agg(F.min(F.struct("text", "lang")).alias("x"), F.max("toxic").alias("toxic"))
    sample = stored(one.select("doc_id", "x.text", "x.lang", "toxic"), "training")
    path, digest = written[-1], lambda i: hashlib.md5(str(i).encode()).hexdigest()
    # Two numbers of each chosen row say which of them fit.
    left, fits = most_bytes, []
    for i, size in sorted(map(tuple, sample.select("doc_id", F.octet_length("text")).collect()), key=lambda r: digest(r[0])):
        if size <= left:
            left -= size
            fits.append((i,))
    taken = sample.join(F.broadcast(docs.sparkSession.createDataFrame(fits, sample.select("doc_id").schema)), "doc_id")  # `most` ids at most
    got = [(r.doc_id, r.text, r.lang, int(r.toxic)) for r in taken.collect()]
    remove(docs.sparkSession, [path])
    return sorted(got, key=lambda r: (digest(r[0]), r[1]))


def score(df: DataFrame, net: Net, text: str = "text", lang: str | None = "lang") -> DataFrame:
    """Adds `score`, `predicted`, and with a language column `lang_threshold` and `lang_predicted`; drops the text."""
    more = {"score": "double", "predicted": "int"} | ({"lang_threshold": "double", "lang_predicted": "int"} if lang else {})
    df = df.drop(*[c for c in more if c not in (text, lang)])
    shape = schema_plus(df.schema, more, drop=text)
    sent = df.sparkSession.sparkContext.broadcast(net)  # a fixed number of weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net = sent.value
        ready = net.tables() if net.usable else None
        for batch in slices(batches, text):
            s = net.scores(texts_of(batch, text), ready)
            columns = {n: batch.column(batch.schema.get_field_index(n)) for n in shape.names if n not in more}
            columns |= {"score": pa.array(s, pa.float64()), "predicted": pa.array((s >= 0.5).astype(np.int32))}
            if lang:
                t = np.array([net.thresholds.get(x, 0.5) for x in batch.column(batch.schema.get_field_index(lang)).to_pylist()])
                columns |= {"lang_threshold": pa.array(t, pa.float64()), "lang_predicted": pa.array((s >= t).astype(np.int32))}
            yield pa.RecordBatch.from_pydict({n: columns[n] for n in shape.names})

    return in_workers(df, run, shape)


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A score for every document, by a net trained on labels outside the held-out fold."""
    docs = documents(spark, sf_dir, "doc_id", "text", "lang")
    rows = training_rows(docs, table(spark, sf_dir, "labels"))
    net = train([r[1] for r in rows], np.array([r[3] for r in rows]), [r[2] for r in rows])
    return score(docs, net).select("doc_id", (fold(F.col("doc_id")) == 0).alias("held_out"), "score", "predicted", "lang_threshold", "lang_predicted")
