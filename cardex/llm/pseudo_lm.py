"""Masked pseudo-likelihood: a bidirectional window network predicts every token from both its sides.

Tokens are words: the ``vocabulary / 2`` most frequent ones of the whole corpus each have a number, all others share
as many hash buckets, inside which a word has its part of the bucket's count. For each place the network sees the ``reach`` tokens
before and after it, never the token itself: embeddings by position, one hidden layer, then a softmax over classes and one over the
members of the token's class (the hidden layer gated by class), so an exact conditional probability costs two square roots of the
vocabulary. A document's score is the sum of log P(word | both sides).

Counts cover all documents (added up before the shuffle); the parts of words in buckets are kept for ``SLOTS`` hash slots at most.
Training takes all documents once, in as many rounds as shares. In a round documents are dealt to shards of about ``SHARD_TOKENS``
tokens by hash, each shard is read in the order of a hash and trained on by minibatch Adagrad, and the shards' weights are averaged in
that order, weighed by tokens, in two levels. So the model follows from the rows alone, not from how the table is cut. The driver only
ever holds one copy of the network, the numbered words and the slots.

Defined results: null, empty and blank texts have 0 tokens, log_prob 0 and mean_log_prob 0; with no token in the corpus, every weight stays
at its start. Only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, as_long, hashes, slices, written


#: Tokens of a shard, about, and of the blocks in which its places are shuffled.
SHARD_TOKENS = 2_000_000
BLOCK_TOKENS = 1 << 16
#: Hash slots of words without a number, at most: two for each distinct word as long as they are fewer.
SLOTS = 1 << 20


@dataclass(frozen=True)
class Shape:
    classes: int = 64
    members: int = 64
    embedding: int = 8
    hidden: int = 24
    reach: int = 2

    @property
    def vocabulary(self) -> int:
        return self.classes * self.members

    def parts(self) -> list[tuple[int, ...]]:
        """Embeddings (one more token: beyond the text), hidden layer, class layer, member layer, biases of each; gates of the classes."""
        v, e, h = self.vocabulary, self.embedding, self.hidden
        return [(v + 1, e), (2 * self.reach * e, h), (h,), (h, self.classes), (self.classes,), (h, self.members), (self.classes, self.members), (self.classes, h)]

    def size(self) -> int:
        return sum(int(np.prod(p)) for p in self.parts())

    def views(self, flat: np.ndarray) -> list[np.ndarray]:
        ends = np.cumsum([0, *(int(np.prod(p)) for p in self.parts())])
        return [flat[a:b].reshape(p) for a, b, p in zip(ends, ends[1:], self.parts())]

    def start(self, share: np.ndarray) -> np.ndarray:
        """Small random weights; biases at the log frequencies of classes and members (``share``: counts of tokens)."""
        flat = np.random.default_rng(1).normal(0, 0.1, self.size()).astype(np.float32)
        parts = self.views(flat)
        parts[2][:] = 0
        grid = (share + 1.0).reshape(self.members, self.classes).T  # token t: class t % classes, member t // classes
        parts[4][:] = np.log(grid.sum(axis=1) / grid.sum())
        parts[6][:] = np.log(grid / grid.sum(axis=1, keepdims=True))
        parts[7][:] += 1
        return flat


def _raised(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray | float]:
    """exp(x - top) (in place of ``x``), its sums by row, and ``top``: one for all rows, or one each where that would leave a row nothing."""
    top = x.max() if x.size else 0.0
    if x.size and (x.max(axis=1) < top - 60).any():
        top = x.max(axis=1, keepdims=True)
    x -= top
    np.exp(x, out=x)
    return x, x.sum(axis=1, keepdims=True), top


def _softmax(x: np.ndarray) -> np.ndarray:
    """Probabilities, in place of ``x``."""
    x, total, _ = _raised(x)
    x /= total
    return x


def _log_total(x: np.ndarray) -> np.ndarray:
    """The log of each row's normaliser; ``x`` is used up."""
    _, total, top = _raised(x)
    return (np.log(total) + top)[:, 0]


def _by_row(row: np.ndarray, values: np.ndarray, rows: int) -> np.ndarray:
    """Sums of the rows of ``values`` that share a number in ``row``."""
    return np.stack([np.bincount(row, weights=values[:, k], minlength=rows) for k in range(values.shape[1])], axis=1)


class Network:
    def __init__(self, shape: Shape, flat: np.ndarray):
        self.shape, self.flat = shape, flat
        self.embed, self.inner, self.inner_bias, self.top, self.top_bias, self.low, self.low_bias, self.gate = shape.views(flat)

    def context(self, token: np.ndarray, row: np.ndarray) -> np.ndarray:
        """Tokens around each place, with the token beyond the text where there is none."""
        reach, n = self.shape.reach, len(token)
        padded = np.concatenate([np.full(reach, -1), row, np.full(reach, -1)])
        values = np.concatenate([np.zeros(reach, dtype=token.dtype), token, np.zeros(reach, dtype=token.dtype)])
        ahead = [d for d in range(2 * reach + 1) if d != reach]
        return np.stack([np.where(padded[d : d + n] == row, values[d : d + n], self.shape.vocabulary) for d in ahead], axis=1)

    def hidden(self, context: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        x = self.embed[context].reshape(len(context), -1)
        return x, np.tanh(x @ self.inner + self.inner_bias)

    def log_prob(self, context: np.ndarray, token: np.ndarray) -> np.ndarray:
        _, h = self.hidden(context)
        member, cls = np.divmod(token, self.shape.classes)
        out = np.zeros(len(token))
        for logits, at in ((h @ self.top + self.top_bias, cls), ((h * self.gate[cls]) @ self.low + self.low_bias[cls], member)):
            out += logits[np.arange(len(token)), at]
            out -= _log_total(logits)
        return out

    def step(self, context: np.ndarray, token: np.ndarray, memory: np.ndarray, rate: float) -> None:
        """One Adagrad step on a minibatch."""
        grad = np.zeros_like(self.flat)
        g_embed, g_inner, g_inner_bias, g_top, g_top_bias, g_low, g_low_bias, g_gate = self.shape.views(grad)
        n, rows, classes = len(token), np.arange(len(token)), self.shape.classes
        x, h = self.hidden(context)
        member, cls = np.divmod(token, classes)
        p = _softmax(h @ self.top + self.top_bias)
        p[rows, cls] -= 1
        g_top[:], g_top_bias[:] = h.T @ p / n, p.sum(axis=0) / n
        gate = self.gate[cls]
        gated = h * gate
        q = _softmax(gated @ self.low + self.low_bias[cls])
        q[rows, member] -= 1
        g_low[:] = gated.T @ q / n
        of_class = np.zeros((n, classes), dtype=h.dtype)
        of_class[rows, cls] = 1.0 / n
        g_low_bias[:] = of_class.T @ q
        back = q @ self.low.T
        g_gate[:] = of_class.T @ (back * h)
        back *= gate
        back += p @ self.top.T
        back *= 1 - h**2
        g_inner[:], g_inner_bias[:] = x.T @ back / n, back.sum(axis=0) / n
        g_embed[:] = _by_row(context.ravel(), (back @ self.inner.T).reshape(-1, self.shape.embedding), len(g_embed)) / n
        memory += grad * grad
        self.flat -= rate * grad / (np.sqrt(memory) + 1e-4)


def counted(docs: DataFrame) -> DataFrame:
    """``h, n``: how often each word comes in the whole corpus."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                words = Words(batch.column("text"))
                n = np.bincount(words.code, minlength=len(words.entries)) if len(words.code) else np.zeros(len(words.entries), dtype=np.int64)
                yield pa.RecordBatch.from_arrays([as_long(hashes(words.entries)), pa.array(n, pa.int64())], names=["h", "n"])

    return written(docs.select("text").mapInArrow(kernel, "h long, n long").groupBy("h").agg(F.sum("n").alias("n")).where("n > 0"), "lm-counts")


def vocabulary(docs: DataFrame, shape: Shape) -> tuple[np.ndarray, np.ndarray, DataFrame]:
    """Hashes of the numbered words (sorted by count), the counts of all tokens of the vocabulary, and the words without a number."""
    counts = counted(docs)
    half = shape.vocabulary // 2
    top = counts.orderBy(F.desc("n"), "h").limit(half).collect()
    numbered = np.array([r["h"] for r in top], dtype=np.int64).view(np.uint64)
    share = np.zeros(shape.vocabulary)
    share[: len(top)] = [r["n"] for r in top]
    # the hash buckets: one row each, the same mixing as in `tokens`
    least = (top[-1]["n"], top[-1]["h"]) if len(top) == half else (0, 0)
    rest = counts.where((F.col("n") < least[0]) | ((F.col("n") == least[0]) & (F.col("h") > least[1])))
    for r in rest.groupBy(F.pmod("h", F.lit(half)).alias("b")).agg(F.sum("n").alias("n")).collect():
        share[half + r["b"]] = r["n"]
    return numbered, share, rest


def parts_of_buckets(rest: DataFrame, shape: Shape) -> np.ndarray:
    """For each hash slot, the log of its part of its bucket, one added to every count; the parts of a bucket sum to 1."""
    half = shape.vocabulary // 2
    each = -(-max(1, min(SLOTS, 2 * rest.count())) // half)
    n = np.ones(half * each)
    # at most SLOTS rows of two numbers, whatever the corpus
    got = rest.groupBy(F.pmod("h", F.lit(half * each)).alias("s")).agg(F.sum("n").alias("n")).toArrow()
    n[np.asarray(got.column("s"))] += np.asarray(got.column("n"))
    return np.log(n / np.tile(n.reshape(each, half).sum(axis=0), each)).astype(np.float32)


def tokens(words: Words, numbered: np.ndarray, shape: Shape, parts: np.ndarray | None = None) -> np.ndarray | tuple[np.ndarray, np.ndarray]:
    """The token of every word: its number, or its hash bucket after the numbered ones; with ``parts``, also the log of its part of the token."""
    half = shape.vocabulary // 2
    h = hashes(words.entries)
    token = half + np.mod(h.view(np.int64), half)
    known = np.zeros(len(h), dtype=bool)
    if len(numbered):
        order = np.argsort(numbered)
        at = np.minimum(np.searchsorted(numbered[order], h), len(numbered) - 1)
        known = numbered[order][at] == h
        token = np.where(known, order[at], token)
    code = words.code if len(words.code) else np.zeros(0, dtype=np.int64)
    if parts is None:
        return token[code]
    return token[code], np.where(known, np.float32(0), parts[np.mod(h.view(np.int64), len(parts))])[code]


def _train_round(docs: DataFrame, shape: Shape, numbered: np.ndarray, flat: np.ndarray, part: int, share: int, rate: float, batch_size: int, shards: int, chunks: int = 4) -> np.ndarray:
    """Local training over the documents of one share, shard by shard, averaged over shards."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, seen, block, held = None, 0, 0, []
        net = memory = None

        def learn(last: bool) -> None:
            """Train on whole blocks of places, at the end on all that are left; where batches were cut makes no difference."""
            nonlocal seen, block, held
            if sum(len(t) for _, t in held) < (1 if last else BLOCK_TOKENS):
                return
            context, token = (np.concatenate([x[i] for x in held]) for i in (0, 1))
            done = len(token) if last else len(token) // BLOCK_TOKENS * BLOCK_TOKENS
            for start in range(0, done, BLOCK_TOKENS):
                stop = min(done, start + BLOCK_TOKENS)
                order = start + np.random.default_rng(block).permutation(stop - start)
                for lo in range(0, len(order), batch_size):
                    at = order[lo : lo + batch_size]
                    net.step(context[at], token[at], memory, rate)
                block += 1
            seen += done
            held = [(context[done:], token[done:])]

        def weights() -> Iterator[pa.RecordBatch]:
            if now is not None:
                learn(True)
            if seen:
                cut = np.array_split(net.flat, chunks)
                yield pa.RecordBatch.from_arrays([pa.array(range(chunks), pa.int32()), pa.array([now] * chunks, pa.int64()), pa.array([seen] * chunks, pa.int64()), pa.array([c.astype("<f4").tobytes() for c in cut], pa.binary())], names=["chunk", "shard", "seen", "weights"])

        for whole in batches:
            of = np.asarray(whole.column("shard"))
            edge = [0, *(np.flatnonzero(np.diff(of)) + 1).tolist(), len(of)]
            for first, end in zip(edge, edge[1:]):
                if end > first and of[first] != now:
                    yield from weights()
                    now, seen, block, held = int(of[first]), 0, 0, []
                    net, memory = Network(shape, flat.copy()), np.full(len(flat), 1e-6, dtype=np.float32)
                for batch in slices(whole.slice(first, end - first), limit=1 << 20):
                    words = Words(batch.column("text"))
                    token = tokens(words, numbered, shape)
                    held.append((net.context(token, words.row()).astype(np.int32), token.astype(np.int32)))
                    learn(False)
        yield from weights()

    def average(table: pa.Table) -> pa.Table:
        rows = sorted(zip(table.column("shard").to_pylist(), table.column("seen").to_pylist(), table.column("weights").to_pylist()))
        seen = sum(n for _, n, _ in rows)
        mean = sum(np.frombuffer(w, dtype="<f4").astype(np.float64) * (n / seen) for _, n, w in rows)
        return pa.table({"chunk": table.column("chunk").slice(0, 1), "shard": pa.array([rows[0][0]], pa.int64()), "seen": pa.array([seen], pa.int64()), "weights": pa.array([mean.astype("<f4").tobytes()], pa.binary())})

    kinds = "chunk int, shard long, seen long, weights binary"
    mine = docs.where(F.pmod(F.xxhash64("doc_id", F.length("text")), F.lit(share)) == part)
    dealt = mine.select("text", F.xxhash64("text", "doc_id").alias("turn")).select("text", "turn", F.pmod(F.col("turn"), F.lit(shards)).alias("shard"))
    learned = dealt.repartition(F.col("shard")).sortWithinPartitions("shard", "turn").select("shard", "text").mapInArrow(kernel, kinds)
    fan = int(np.ceil(np.sqrt(shards)))
    once = learned.groupBy("chunk", F.pmod("shard", F.lit(fan)).alias("fan")).applyInArrow(average, kinds)
    got = {r["chunk"]: r["weights"] for r in once.groupBy("chunk").applyInArrow(average, kinds).collect()}
    return np.concatenate([np.frombuffer(got[c], dtype="<f4") for c in range(chunks)]).astype(np.float32) if got else flat


@dataclass(frozen=True)
class Model:
    shape: Shape
    numbered: np.ndarray
    flat: np.ndarray
    parts: np.ndarray | None = None  # None: a bucket's words all get its whole probability


def train(docs: DataFrame, shape: Shape = Shape(), rounds: int = 2, share: int = 2, rate: float = 0.15, batch_size: int = 2048, shard_tokens: int = SHARD_TOKENS, words: bool = False) -> Model:
    """Train on ``rounds / share`` of all documents (all of them unless told otherwise), a different part in each round.

    The model tells tokens; with ``words`` it also tells the words of a bucket apart.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    numbered, counts, *rest = vocabulary(docs, shape)
    flat = shape.start(counts)
    shards = max(1, round(counts.sum() / share / shard_tokens))
    for part in range(rounds):
        flat = _train_round(docs, shape, numbered, flat, part, share, rate, batch_size, shards)
    return Model(shape, numbered, flat, parts_of_buckets(rest[0], shape) if words and rest else None)


def score(docs: DataFrame, model: Model, places: int = 4096) -> DataFrame:
    """``doc_id, n_tokens, log_prob, mean_log_prob`` of every whole text."""
    shape, numbered, flat, parts = model.shape, model.numbered, model.flat, model.parts

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net = Network(shape, flat)
        for whole in batches:
            for batch in slices(whole):
                words = Words(batch.column("text"))
                token, inside = tokens(words, numbered, shape, np.zeros(1, dtype=np.float32) if parts is None else parts)
                row = words.row()
                context = net.context(token, row)
                each = [net.log_prob(context[lo : lo + places], token[lo : lo + places]) for lo in range(0, len(token), places)]
                total = np.bincount(row, weights=np.concatenate(each) + inside if each else None, minlength=words.rows)
                mean = total / np.maximum(1, words.count)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(words.count, pa.int64()), pa.array(total.astype(float)), pa.array(mean.astype(float))], names=["doc_id", "n_tokens", "log_prob", "mean_log_prob"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(kernel, "doc_id long, n_tokens long, log_prob double, mean_log_prob double")
