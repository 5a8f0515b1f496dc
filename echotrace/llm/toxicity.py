"""Toxicity (operator 4): a linear-chain conditional random field tags toxic tokens; marginals make scores and spans.

Documents alone are labelled, so tokens get their labels by distant supervision: a token of a toxic training document
is labelled toxic where its word, or its word's first five letters, is far commoner in toxic than in clean training
documents. The field has two states; its emissions depend on the evidence bins of a token and of its two neighbours,
its transitions are learned with them by maximum likelihood on whole training texts. Exact forward-backward runs over
all tokens of a chunk at once: the chain is laid out in rows whose 2 x 2 transfer products are joined end to end, and
the first token of a text forgets the state before it. A text's score is a logistic function of its marginals.

Training reads a bounded sample of labelled rows; scoring reads every text whole. Labels, lang, source and doc_id never
enter a score.

Defined cases: null or empty text has no tokens and gets the score of no evidence; no labels of one kind: every score
is 0; ties and repeated rows are scored alike; extra columns stay in `filter_toxic` and are ignored by the query.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_mod, only, text_chunks
from .samples import labelled_sample

#: Bounds: labelled documents for the word evidence and the calibration, entries of the lexicon, and for the field pieces
#: of labelled documents and tokens of a piece.
MOST_LABELLED = 16_000
MOST_CHAINS = 1_600
CHAIN = 2_048
MOST_WORDS = 50_000
#: Evidence: smoothed log odds of a word's document frequency in toxic against clean texts, cut at these values.
CUTS = np.array([0.7, 1.4, 2.1, 2.8, 3.5])
BINS = len(CUTS) + 1
LEAST_DOCS = 5
PREFIX = 5
THRESHOLD = 0.3
TOKEN = re.compile(r"\w+")
_ROW = 128


class Evidence(dict):
    """Word -> bin of its word evidence + BINS * bin of its prefix evidence; filled as words come, emptied when large."""

    def __init__(self, words: dict[str, int], prefixes: dict[str, int]):
        super().__init__()
        self.words, self.prefixes = words, prefixes

    def __missing__(self, word: str) -> int:
        low = word.lower()
        bin_ = self.words.get(low, 0) + BINS * self.prefixes.get(low[:PREFIX], 0)
        if len(self) > 200_000:
            self.clear()
        self[word] = bin_
        return bin_


@dataclass
class Field:
    """Weights of the state 1: by own bin, by each neighbour's bin; transitions and start, as log potentials."""

    own: np.ndarray = field(default_factory=lambda: np.zeros(BINS * BINS))
    before: np.ndarray = field(default_factory=lambda: np.zeros(BINS * BINS))
    after: np.ndarray = field(default_factory=lambda: np.zeros(BINS * BINS))
    move: np.ndarray = field(default_factory=lambda: np.zeros((2, 2)))
    start: np.ndarray = field(default_factory=lambda: np.zeros(2))

    def emissions(self, bins: np.ndarray, first: np.ndarray) -> np.ndarray:
        left, right = neighbours(bins, first)
        return self.own[bins] + self.before[left] + self.after[right]


def neighbours(bins: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The bins before and after each token, 0 beyond its text."""
    left, right = np.zeros_like(bins), np.zeros_like(bins)
    left[1:] = np.where(first[1:], 0, bins[:-1])
    right[:-1] = np.where(first[1:], 0, bins[1:])
    return left, right


def _transfers(emission: np.ndarray, first: np.ndarray, move: np.ndarray, start: np.ndarray) -> np.ndarray:
    """2 x 2 transfer products of the tokens, laid out as place in the row x 2 x 2 x row; the rest of the last row is neutral."""
    n = len(emission)
    rows = -(-n // _ROW)
    pad = rows * _ROW - n
    emit = np.ones((rows * _ROW, 2))
    emit[:n, 1] = np.exp(np.clip(emission, -30, 30))
    transfer = np.where(np.concatenate([first, np.ones(pad, bool)])[:, None, None], np.exp(start)[None, None, :], np.exp(move)[None])
    if pad:
        transfer[n:] = np.eye(2)
    return (transfer * emit[:, None, :]).reshape(rows, _ROW, 2, 2).transpose(1, 2, 3, 0).copy()


def _row_products(m: np.ndarray) -> np.ndarray:
    product = np.zeros((2, 2, m.shape[3]))
    product[0, 0] = product[1, 1] = 1
    for t in range(_ROW):
        product = np.stack([np.stack([product[i, 0] * m[t, 0, j] + product[i, 1] * m[t, 1, j] for j in (0, 1)]) for i in (0, 1)])
        product /= product.sum((0, 1)) + 1e-300
    return product


def _through(state: tuple[float, float], listed: list, backward: bool) -> tuple[np.ndarray, tuple[float, float]]:
    """The messages at the near end of each row, and the one beyond the last."""
    out = np.zeros((2, len(listed)))
    for r in range(len(listed) - 1, -1, -1) if backward else range(len(listed)):
        (a, b), (c, d) = listed[r]
        out[:, r] = state
        x, y = (a * state[0] + b * state[1], c * state[0] + d * state[1]) if backward else (state[0] * a + state[1] * c, state[0] * b + state[1] * d)
        z = x + y or 1.0
        state = (x / z, y / z)
    return out, state


def forward_backward(emission: np.ndarray, first: np.ndarray, move: np.ndarray, start: np.ndarray, alpha: tuple[float, float] = (1.0, 0.0), beta: tuple[float, float] = (1.0, 1.0)) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(P(state 1) of each token, P(state before, state) summed over the pairs that end in each token's row, log normaliser
    of each token). `first` marks the first token of each text; alpha and beta are the messages from outside."""
    n = len(emission)
    if not n:
        return np.zeros(0), np.zeros((0, 2, 2)), np.zeros(0)
    m = _transfers(emission, first, move, start)
    rows = m.shape[3]
    listed = _row_products(m).transpose(2, 0, 1).tolist()
    now, _ = _through(alpha, listed, False)
    beta_out, _ = _through(beta, listed, True)
    forth, back, before, total = np.zeros((_ROW, 2, rows)), np.zeros((_ROW, 2, rows)), np.zeros((_ROW, 2, rows)), np.zeros((_ROW, rows))
    for t in range(_ROW):
        before[t] = now
        now = np.stack([now[0] * m[t, 0, j] + now[1] * m[t, 1, j] for j in (0, 1)])
        total[t] = now.sum(0) + 1e-300
        now = now / total[t]
        forth[t] = now
    now = beta_out
    for t in range(_ROW - 1, -1, -1):
        back[t] = now
        now = np.stack([m[t, i, 0] * now[0] + m[t, i, 1] * now[1] for i in (0, 1)])
        now = now / (now.sum(0) + 1e-300)
    both = forth * back
    marginal = (both[:, 1] / (both.sum(1) + 1e-300)).T.reshape(-1)[:n]
    pair = before[:, :, None, :] * m * back[:, None, :, :]
    pair /= pair.sum((1, 2), keepdims=True) + 1e-300
    return marginal, pair.transpose(3, 0, 1, 2).reshape(-1, 2, 2)[:n], np.log(total).T.reshape(-1)[:n]


def marginals_in_pieces(emission: np.ndarray, first: np.ndarray, move: np.ndarray, start: np.ndarray, piece: int = 1 << 17) -> np.ndarray:
    """P(state 1) of each token, exact, with memory for one piece of tokens at a time: a first pass takes the messages
    over the pieces' ends."""
    cuts = [slice(a, a + piece) for a in range(0, len(emission), piece)]
    if len(cuts) < 2:
        return forward_backward(emission, first, move, start)[0]
    listed = [_row_products(_transfers(emission[c], first[c], move, start)).transpose(2, 0, 1).tolist() for c in cuts]
    forth, back = [(1.0, 0.0)], [(1.0, 1.0)]
    for rows in listed[:-1]:
        forth.append(_through(forth[-1], rows, False)[1])
    for rows in listed[:0:-1]:
        back.append(_through(back[-1], rows, True)[1])
    return np.concatenate([forward_backward(emission[c], first[c], move, start, f, b)[0] for c, f, b in zip(cuts, forth, back[::-1], strict=True)])


def _unpack(weights: np.ndarray) -> Field:
    k = BINS * BINS
    return Field(weights[:k], weights[k : 2 * k], weights[2 * k : 3 * k], weights[3 * k : 3 * k + 4].reshape(2, 2), weights[3 * k + 4 :])


def _ascend(weights: np.ndarray, gradient: Callable[[np.ndarray], np.ndarray], steps: int, rate: float) -> np.ndarray:
    """Adam."""
    mean, square = np.zeros_like(weights), np.zeros_like(weights)
    for step in range(1, steps + 1):
        g = gradient(weights)
        mean, square = 0.9 * mean + 0.1 * g, 0.99 * square + 0.01 * g**2
        weights = weights + rate * (mean / (1 - 0.9**step)) / (np.sqrt(square / (1 - 0.99**step)) + 1e-6)
    return weights


def train(bins: np.ndarray, first: np.ndarray, gold: np.ndarray, toxic: np.ndarray | None = None, steps: int = 60, rate: float = 0.25, ridge: float = 2.0, refine: int = 30) -> Field:
    """Maximum likelihood with a ridge on the exact gradient: first of the token labels `gold`, then, given the label
    `toxic` of each text, of those: a clean text has no toxic token, a toxic one has one at least, whichever it is."""
    k = BINS * BINS
    left, right = neighbours(bins, first)
    inner = ~first

    def counts(p: np.ndarray, pairs: np.ndarray, weight: np.ndarray) -> np.ndarray:
        """Weighted sums of the features: by own bin, by each neighbour's bin, of moves and of starts."""
        w = p * weight
        moves = np.einsum("n,nij->ij", weight[inner], pairs[inner])
        on_start = w[first].sum()
        return np.concatenate([np.bincount(bins, w, k), np.bincount(left, w, k), np.bincount(right, w, k), moves.ravel(), [weight[first].sum() - on_start, on_start]])

    def one_hot(state: np.ndarray) -> np.ndarray:
        pairs = np.zeros((len(state), 2, 2))
        pairs[np.arange(1, len(state)), state[:-1], state[1:]] = 1
        return pairs

    every = np.ones(len(bins))
    target = counts(gold.astype(float), one_hot(gold), every)

    def by_token(weights: np.ndarray) -> np.ndarray:
        model = _unpack(weights)
        p, pairs, _ = forward_backward(model.emissions(bins, first), first, model.move, model.start)
        return target - counts(p, pairs, every) - ridge * weights

    weights = np.zeros(3 * k + 6)
    weights[0], weights[-2] = -2.0, -1.0
    weights = _ascend(weights, by_token, steps, rate)
    if toxic is None or not refine:
        return _unpack(weights)
    text = np.cumsum(first) - 1
    size = np.bincount(text)
    nothing = one_hot(np.zeros(len(bins), np.int64))

    def by_text(weights: np.ndarray) -> np.ndarray:
        model = _unpack(weights)
        p, pairs, log_z = forward_backward(model.emissions(bins, first), first, model.move, model.start)
        clean = np.minimum(model.start[0] + (size - 1) * model.move[0, 0] - np.bincount(text, log_z), -1e-9)  # log P(no toxic token)
        # d log P(label) = weight x (expected features - those of no toxic token)
        weight = np.where(toxic == 1, np.minimum(np.exp(clean) / -np.expm1(clean), 1.0), -1.0)[text]
        return counts(p, pairs - nothing, weight) - ridge * (weights - before)

    before = weights.copy()
    return _unpack(_ascend(weights, by_text, refine, rate / 5))


@dataclass
class Model:
    words: dict[str, int]
    prefixes: dict[str, int]
    chain: Field
    logit: np.ndarray

    def evidence(self) -> Evidence:
        return Evidence(self.words, self.prefixes)

    def marginals(self, texts: list[str], evidence: Evidence) -> tuple[np.ndarray, np.ndarray]:
        """(P(toxic) of every token of the texts, offsets of the texts' tokens)."""
        lists = [_bins(t, evidence) for t in texts]
        bounds = np.concatenate([[0], np.cumsum([len(x) for x in lists])]).astype(np.int64)
        bins = np.frombuffer(b"".join(lists), np.uint8)
        first = np.zeros(len(bins), bool)
        first[bounds[:-1][np.diff(bounds) > 0]] = True
        return marginals_in_pieces(self.chain.emissions(bins, first), first, self.chain.move, self.chain.start), bounds

    def score(self, p: np.ndarray, bounds: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-summaries(p, bounds) @ self.logit)) if len(self.logit) else np.zeros(len(bounds) - 1)


def summaries(p: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """A constant, the log odds that any token is toxic, the log of the expected count, and the log of the largest marginal's odds."""
    n = len(bounds) - 1
    row = np.repeat(np.arange(n), np.diff(bounds))
    expected = np.bincount(row, p, n)
    none = np.bincount(row, np.log1p(-np.clip(p, 0, 1 - 1e-9)), n)
    most = np.zeros(n)
    np.maximum.at(most, row, p)
    odds = lambda q: np.log(np.clip(q, 1e-5, 1)) - np.log(np.clip(1 - q, 1e-5, 1))
    return np.column_stack([np.ones(n), odds(-np.expm1(none)) / 5, np.log1p(expected), odds(most) / 5])


def calibrate(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> np.ndarray:
    w = np.zeros(x.shape[1])
    for _ in range(25):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        hessian = (x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w))
        w = w + np.linalg.solve(hessian, x.T @ (y - p) - ridge * w)
    return w


def _bins(text: str, evidence: Evidence) -> bytes:
    """Evidence bins of the tokens, one byte each."""
    if len(text) > 1 << 20:  # without a list of all tokens
        return bytes(evidence[m.group()] for m in TOKEN.finditer(text))
    return bytes([evidence[w] for w in TOKEN.findall(text)])


def _texts(rows: pa.RecordBatch) -> list[str]:
    return [t or "" for t in rows.column(rows.schema.get_field_index("text")).to_pylist()]


def _lexicon(sample: DataFrame, n_toxic: int, n_clean: int) -> tuple[dict[str, int], dict[str, int]]:
    """Evidence bins of the words and prefixes that are commoner in toxic texts; bounded by MOST_WORDS each."""

    def distinct(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, _, _ in text_chunks(batches):
            counts: dict[tuple[str, bool, int], int] = {}
            for text, label in zip(_texts(rows), rows.column(rows.schema.get_field_index("label")).to_pylist(), strict=True):
                words = set(TOKEN.findall(text.lower()))
                for key in [(w, False, label) for w in words] + [(w, True, label) for w in {w[:PREFIX] for w in words if len(w) >= PREFIX}]:
                    counts[key] = counts.get(key, 0) + 1
            keys = list(counts)
            yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.bool_()), pa.array([k[2] for k in keys], pa.int32()), pa.array(list(counts.values()), pa.int64())], names=["word", "prefix", "label", "n"])

    table = sample.mapInArrow(distinct, "word string, prefix boolean, label int, n long").groupBy("word", "prefix").agg(F.sum(F.col("n") * F.col("label")).alias("toxic"), F.sum(F.col("n") * (1 - F.col("label"))).alias("clean"))
    odds = F.log((F.col("toxic") + 0.3) / (n_toxic + 1)) - F.log((F.col("clean") + 0.3) / (n_clean + 1))
    strong = table.where(F.col("toxic") >= LEAST_DOCS).withColumn("odds", odds).where(F.col("odds") > float(CUTS[0]))
    out: tuple[dict[str, int], dict[str, int]] = ({}, {})
    for r in strong.orderBy(F.desc("odds"), "word", "prefix").limit(2 * MOST_WORDS).collect():
        out[r["prefix"]][r["word"]] = int(np.searchsorted(CUTS, r["odds"]))
    return out


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", modulus: int = 4, held_out: int = 2, most: int = MOST_LABELLED) -> Model:
    sample = labelled_sample(docs, labels, label, modulus, held_out, most, balanced=True).persist()
    try:
        sizes = {r["label"]: r["n"] for r in sample.groupBy("label").agg(F.count(F.lit(1)).alias("n")).collect()}
        if not sizes.get(1) or not sizes.get(0):
            return Model({}, {}, Field(), np.zeros(0))
        words, prefixes = _lexicon(sample, sizes[1], sizes[0])
        model = Model(words, prefixes, Field(), np.zeros(0))

        def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            evidence = model.evidence()
            for rows, _, _ in text_chunks(batches):
                for doc_id, label, bins in zip(rows.column(0).to_pylist(), rows.column(rows.schema.get_field_index("label")).to_pylist(), (_bins(t, evidence) for t in _texts(rows)), strict=True):
                    pieces = [bins[a : a + CHAIN] for a in range(0, len(bins), CHAIN)]
                    yield pa.RecordBatch.from_arrays([pa.array([doc_id] * len(pieces), pa.int64()), pa.array(range(len(pieces)), pa.int64()), pa.array(pieces, pa.binary()), pa.array([label] * len(pieces), pa.int32())], names=["doc_id", "piece", "bins", "label"])

        coded = sample.mapInArrow(encode, "doc_id long, piece long, bins binary, label int")
        chains = coded.orderBy(F.xxhash64("doc_id", "piece"), "doc_id", "piece", "bins").limit(MOST_CHAINS).collect()
        if chains:
            bins = np.frombuffer(b"".join(bytes(r["bins"]) for r in chains), np.uint8).astype(np.int64)
            size = np.array([len(r["bins"]) for r in chains])
            first = np.zeros(len(bins), bool)
            first[np.concatenate([[0], np.cumsum(size)[:-1]])] = True
            labels_of = np.array([r["label"] for r in chains])
            toxic = np.repeat(labels_of, size)
            strong = (bins % BINS >= BINS - 2) | (bins // BINS >= BINS - 1)
            # a piece of a longer toxic text need not hold its toxic words: it counts only if it holds strong evidence
            usable = (labels_of == 0) | (np.array([r["piece"] for r in chains]) == 0) | np.bincount(np.cumsum(first) - 1, strong).astype(bool)
            keep = np.repeat(usable, size)
            model.chain = train(bins[keep], first[keep], (strong & (toxic == 1)).astype(np.int64)[keep], labels_of[usable])

        def summarise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            evidence = model.evidence()
            for rows, _, _ in text_chunks(batches):
                x = summaries(*model.marginals(_texts(rows), evidence))
                yield pa.RecordBatch.from_arrays([pa.array(list(x), pa.list_(pa.float64())), rows.column(rows.schema.get_field_index("label"))], names=["x", "label"])

        seen = sample.mapInArrow(summarise, "x array<double>, label int").collect()
    finally:
        sample.unpersist()
    x, y = np.array([r["x"] for r in seen]), np.array([r["label"] for r in seen], float)
    model.logit = calibrate(x, y)
    known = labels.where(F.col(label).isNotNull() & (crc_mod("doc_id", modulus) != held_out)).agg(F.avg(label).alias("p")).first()["p"]
    base, drawn = np.clip(float(known), 1e-4, 1 - 1e-4), y.mean()
    model.logit[0] += np.log(base / (1 - base)) - np.log(drawn / (1 - drawn))  # the sample is balanced, the table isn't
    return model


def score(docs: DataFrame, model: Model, spans: bool = False) -> DataFrame:
    """doc_id, score and n_toxic of every whole text; with `spans`, also the character offsets of toxic runs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        evidence = model.evidence()
        for rows, _, _ in text_chunks(batches):
            texts = _texts(rows)
            p, bounds = model.marginals(texts, evidence)
            hot = p >= 0.5
            count = np.add.reduceat(np.append(hot, False), bounds[:-1]) * (np.diff(bounds) > 0) if len(texts) else np.zeros(0)
            out = [rows.column(0), pa.array(model.score(p, bounds)), pa.array(count.astype(np.int64))]
            if spans:
                out.append(pa.array([_runs(t, hot[a:b]) if hot[a:b].any() else [] for t, a, b in zip(texts, bounds[:-1], bounds[1:], strict=True)], pa.list_(pa.list_(pa.int64()))))
            yield pa.RecordBatch.from_arrays(out, names=["doc_id", "score", "n_toxic", "spans"][: len(out)])

    return only(docs, "doc_id", "text").mapInArrow(run, "doc_id long, score double, n_toxic long" + ", spans array<array<bigint>>" * spans)


def _runs(text: str, hot: np.ndarray) -> list[list[int]]:
    """[start, end) of each run of toxic tokens."""
    out: list[list[int]] = []
    for i, m in enumerate(TOKEN.finditer(text)):
        if hot[i]:
            if i and hot[i - 1]:
                out[-1][1] = m.end()
            else:
                out.append([m.start(), m.end()])
    return out


def filter_toxic(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """All columns of the rows whose text scores under the threshold, in one pass beside the other columns."""
    schema = docs.schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        evidence = model.evidence()
        for rows, _, _ in text_chunks(batches):
            keep = model.score(*model.marginals(_texts(rows), evidence)) < threshold
            yield rows.filter(pa.array(keep))

    return docs.mapInArrow(run, schema)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    scored = score(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")), spans=True)
    return scored.select("doc_id", (crc_mod("doc_id", 4) == 2).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "n_toxic", "spans")
