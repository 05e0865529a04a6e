"""Scores of texts under an n-gram model with deleted interpolation.

Tokens are white-space separated words, A-Z lower-cased, and one end token for each text; a text's first word follows
the end of another. With order two a token's probability mixes three maximum-likelihood estimates: of the word after its
context, of the word alone, and even chances over the vocabulary and one unknown word. The
mixture depends on how often the context was seen: contexts fall into buckets by the logarithm of
their count, and each bucket's weights are learned by expectation-maximisation on held-out counts, where each
training token is held out in turn: its own occurrence is deleted from the counts that predict it. Each
order beyond two mixes its own estimate with the probability of the order below, by weights learned in the same way.

Counts cover all training texts. Each block of documents sends its distinct n-grams, as sorted
hash arrays with counts, to buckets of hash space and gets totals back (see :mod:`blocks`); a block never
sees the vocabulary. Words have 64-bit hashes: two of n distinct words collide with probability n^2 / 2^65. Longer n-grams
have 20 bits more than their number needs, so one in a million at most shares its count with another.
For learning, counts above ``EXACT`` are rounded to ``PER_OCTAVE`` classes an octave; scores use exact counts.

Defined results: a null or empty text is its end token; with no training texts every token is unknown and all
probability is even; repeated rows count as often as they come; a row with a null key is scored as ``trains`` says, and
where that is null it is no training text.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.llm.blocks import (
    U64, blocked, bucket_edges, count_of, mixed, pack, pack_sorted, span_hashes, text_bytes, unpack, unpack_sorted,
)
from curvewright.llm.columns import fold, utf8
from curvewright.session import materialize, ship

END = U64(0x51AB17E5D0C0FFEE)
SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, 9, 10, 11, 12, 13]] = True
SLAB = 1 << 19
#: Log-scale classes of counts for the mixture's histogram: exact below 16, then eight to an octave.
EXACT, PER_OCTAVE, CLASSES = 16, 8, 512


def word_hashes(text: bytes) -> np.ndarray:
    """One hash for each word of ``text`` in order; very long texts are taken in slabs cut at white space."""
    out = []
    at = 0
    while at < len(text):
        stop = at + SLAB
        if stop < len(text):
            gap = next((g for g in range(stop, len(text)) if SPACE[text[g]]), len(text))
            stop = gap
        data = np.frombuffer(text[at:stop].lower(), np.uint8)
        solid = np.concatenate([[False], ~SPACE[data], [False]])
        flips = np.flatnonzero(solid[1:] != solid[:-1])
        out.append(span_hashes(data, flips[::2], flips[1::2]))
        at = stop
    return np.concatenate(out) if out else np.zeros(0, dtype=U64)


def tokens(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all texts' tokens, ends included, and how many each text has."""
    parts, lengths = [], np.zeros(len(texts), dtype=np.int64)
    group, size, first = [], 0, 0

    def flush(upto):
        nonlocal group, size, first
        if not group:
            return
        if len(group) == 1:
            words = word_hashes(group[0])
            lengths[first] = len(words) + 1
            parts.extend((words, np.array([END])))
        else:  # one prefix sum over several texts
            data = np.frombuffer(b"\n".join(group).lower(), np.uint8)
            solid = np.concatenate([[False], ~SPACE[data], [False]])
            flips = np.flatnonzero(solid[1:] != solid[:-1])
            words = span_hashes(data, flips[::2], flips[1::2])
            stops = np.cumsum([len(t) + 1 for t in group])
            n = np.diff(np.searchsorted(flips[::2], stops), prepend=0)
            lengths[first:upto] = n + 1
            parts.append(np.insert(words, np.cumsum(n), END))
        group, size, first = [], 0, upto

    for i, text in enumerate(texts):
        if size + len(text) > SLAB:
            flush(i)
        group.append(text)
        size += len(text)
    flush(len(texts))
    return (np.concatenate(parts) if parts else np.zeros(0, dtype=U64)), lengths


class Counted:
    """A block's tokens: its distinct n-grams of each order in hash order, and where each token is among them."""

    def __init__(self, texts: list[bytes], trains: np.ndarray, order: int, bits: int):
        toks, self.lengths = tokens(texts)
        self.train = np.repeat(trains, self.lengths)
        place = np.arange(len(toks)) - np.repeat(np.cumsum(self.lengths) - self.lengths, self.lengths)
        self.keys, self.places, self.counts = [], [], []
        gram = toks
        for n in range(order):
            if n:
                back = np.full(len(toks), END)
                back[n:] = toks[: len(toks) - n] if n < len(toks) else back[n:]
                back[place < n] = END
                gram = mixed(gram * U64(0x9FB21C651E98DF25) + back)
            distinct, at = np.unique(gram >> U64(64 - bits) if n else gram, return_inverse=True)
            self.keys.append(distinct)
            self.places.append(at)
            self.counts.append(np.bincount(at[self.train], minlength=len(distinct)).astype(np.uint32))


def grade(counts: np.ndarray) -> np.ndarray:
    """The log-scale class of each count."""
    high = np.maximum(counts, EXACT).astype(float)
    return np.where(counts < EXACT, counts, EXACT + np.floor(PER_OCTAVE * np.log2(high / EXACT) + 1e-9)).astype(np.int64)


def graded(classes: np.ndarray) -> np.ndarray:
    """A count in the middle of each class."""
    return np.where(classes < EXACT, classes, EXACT * 2.0 ** ((classes - EXACT + 0.5) / PER_OCTAVE))


def contexts_of(counts: np.ndarray, starts: int) -> np.ndarray:
    """How often what stands before each token of one text was seen: the text's start, or the n-gram that ends there."""
    return np.concatenate([[starts], counts[:-1]])


def count_tokens(docs: DataFrame, trains, id_col: str, text_col: str, order: int, block_bytes: int, bucket_bytes: int, buckets: int) -> DataFrame:
    """A table of every document's tokens as counts ``c1``, ``c2`` ...: of each token, of it with the one before it, and so on.

    ``known`` adds up over all rows to the number of distinct training tokens.
    """
    size = text_bytes(docs, text_col)
    blocks, buckets = count_of(size, block_bytes), max(buckets, count_of(size, bucket_bytes))
    bits = min(64, size.bit_length() + 20)
    widths = [64] + [bits] * (order - 1)
    rows = blocked(docs, blocks, id_col, text_col).withColumn("train", F.coalesce(trains(F.col("doc_id")), F.lit(False)))
    key = rows.schema["doc_id"].dataType

    def counted(table):
        train = np.asarray(table.column("train").combine_chunks().to_numpy(zero_copy_only=False), dtype=bool)
        return Counted(utf8(table.column("text").combine_chunks()), train, order, bits)

    def send(table):
        held = counted(table)
        block = table.column("block")[0].as_py()
        out = []
        for n in range(order):
            edges = bucket_edges(held.keys[n], buckets, widths[n])
            for bucket, (a, b) in enumerate(zip(edges, edges[1:])):
                if a < b:
                    out.append((block, n, bucket, pack_sorted(held.keys[n][a:b]), pack(held.counts[n][a:b])))
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), (pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary()))], ["block", "order", "bucket", "keys", "counts"])

    def total(table):
        sent = [unpack_sorted(k) for k in table.column("keys").to_pylist()]
        counts = np.concatenate([unpack(c, np.uint32) for c in table.column("counts").to_pylist()])
        distinct, place = np.unique(np.concatenate(sent), return_inverse=True)
        totals = np.bincount(place, weights=counts, minlength=len(distinct)).astype(np.uint64)
        back = np.split(totals[place], np.cumsum([len(s) for s in sent])[:-1])
        known = np.zeros(table.num_rows, np.int64)  # told to one block alone
        known[int(np.argmin(table.column("block").to_numpy()))] = int((totals > 0).sum())
        return pa.Table.from_arrays([*(table.column(c) for c in ("block", "order", "bucket")), pa.array([pack(b) for b in back], pa.binary()), pa.array(known)], ["block", "order", "bucket", "totals", "known"])

    names = ["doc_id", "train", "n_tokens", "known", *(f"c{n + 1}" for n in range(order))]
    fields = ", ".join(f"{n} {t}" for n, t in zip(names, [key.simpleString(), "boolean", "bigint", "bigint"] + ["binary"] * order))

    def receive(texts, replies):
        if texts.num_rows == 0:
            return pa.Table.from_arrays([pa.array([], t) for t in (texts.schema.field("doc_id").type, pa.bool_(), pa.int64(), pa.int64(), *[pa.binary()] * order)], names)
        held = counted(texts)
        back = sorted(zip(*(replies.column(c).to_pylist() for c in ("order", "bucket", "totals", "known"))))
        ends = np.cumsum(held.lengths)[:-1]
        columns = []
        for n in range(order):
            totals = np.concatenate([unpack(t, np.uint64) for o, _, t, _ in back if o == n])
            columns.append(pa.array([_plain(x) for x in np.split(totals[held.places[n]], ends)], pa.binary()))
        known = np.zeros(texts.num_rows, np.int64)
        known[0] = sum(r[3] for r in back if r[0] == 0)
        return pa.Table.from_arrays([texts.column("doc_id"), texts.column("train"), pa.array(held.lengths, pa.int64()), pa.array(known), *columns], names)

    ship(docs.sparkSession)
    sent = rows.groupBy("block").applyInArrow(send, "block int, order int, bucket int, keys binary, counts binary")
    replies = sent.groupBy("order", "bucket").applyInArrow(total, "block int, order int, bucket int, totals binary, known bigint")
    return rows.groupBy("block").cogroup(replies.groupBy("block")).applyInArrow(receive, fields)


def _plain(counts: np.ndarray) -> bytes:
    """Counts as 32-bit numbers by byte planes, as Parquet compresses them best; larger ones take 64 bits."""
    wide = bool(len(counts)) and int(counts.max()) >= 1 << 32
    values = counts.astype("<u8" if wide else "<u4")
    return bytes([wide]) + values.view(np.uint8).reshape(len(values), -1).T.tobytes()


def _counts(data: bytes) -> np.ndarray:
    size = 8 if data[0] else 4
    planes = np.frombuffer(data, np.uint8, offset=1).reshape(size, -1)
    return np.ascontiguousarray(planes.T).reshape(-1).view(f"<u{size}").astype(np.int64)


class Model:
    """Weights by bucket: of the three estimates of order two, then of each further order's own estimate."""

    def __init__(self, total: int, vocabulary: int):
        self.total, self.vocabulary = total, vocabulary
        self.weights = np.full((66, 3), 1 / 3)
        self.weights[0] = (0.0, 0.5, 0.5)
        if not total:
            self.weights[:] = (0.0, 0.0, 1.0)
        self.further: list[np.ndarray] = []

    def chances(self, counts: list[np.ndarray], deleted: int = 0) -> np.ndarray:
        """The probability of each token of one text, with ``deleted`` occurrences of it taken from the counts."""
        starts = int(counts[0][-1])
        context = contexts_of(counts[0], starts) - deleted
        out = (self.weights[bucket_of(context)].T * estimates(context, counts[1] - deleted, counts[0] - deleted, self.total - deleted, self.vocabulary)).sum(axis=0)
        for n, weights in enumerate(self.further, 2):
            context = contexts_of(counts[n - 1], starts) - deleted
            own = weights[bucket_of(context)]
            out = own * np.where(context > 0, (counts[n] - deleted) / np.maximum(context, 1), 0.0) + (1 - own) * out
        return out


def histogram(counted: DataFrame, classes) -> tuple[np.ndarray, np.ndarray]:
    """The three classes that ``classes`` gives each training token from its text's counts, and how many tokens have them.

    What comes to the driver has at most ``CLASSES`` ** 3 rows, of which a corpus fills a small part
    that grows with the logarithm of its size.
    """
    names = [c for c in counted.columns if c[0] == "c"]

    def work(batches):
        for batch in batches:
            keys = []
            for row in zip(*(batch.column(c).to_pylist() for c in names)):
                a, b, c = classes([_counts(x) for x in row])
                keys.append((a * CLASSES + b) * CLASSES + c)
            if keys:
                k, n = np.unique(np.concatenate(keys), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(k, pa.int64()), pa.array(n, pa.int64())], ["k", "n"])

    found = counted.where("train").select(*names).mapInArrow(work, "k bigint, n bigint").groupBy("k").agg(F.sum("n").alias("n")).toArrow()
    k = found.column("k").to_numpy()
    return np.stack([k // CLASSES**2, k // CLASSES % CLASSES, k % CLASSES]), found.column("n").to_numpy().astype(float)


def bucket_of(contexts: np.ndarray) -> np.ndarray:
    """Contexts never seen, seen once, twice, up to 4, 8 ... times."""
    return np.where(contexts < 1, 0, 1 + np.ceil(np.log2(np.maximum(contexts, 1)))).astype(np.int64)


def estimates(context, pair, word, total: float, vocabulary: float) -> np.ndarray:
    """The three estimates, one row each."""
    return np.stack([
        np.where(context > 0, pair / np.maximum(context, 1), 0.0),
        np.broadcast_to(word / max(total, 1.0), np.shape(pair)),
        np.full(np.shape(pair), 1.0 / (vocabulary + 1)),
    ])


def mixture(at: np.ndarray, each: np.ndarray, n: np.ndarray, weights: np.ndarray, rounds: int) -> np.ndarray:
    """Weights by bucket and estimate, by expectation-maximisation from ``weights``; the first estimate has none in bucket 0."""
    for _ in range(rounds):
        share = weights[at].T * each
        share *= n / np.maximum(share.sum(axis=0), 1e-300)
        mass = np.stack([np.bincount(at, weights=s, minlength=66) for s in share], axis=1) + 0.01
        mass[0, 0] = 0.0
        now = mass / mass.sum(axis=1, keepdims=True)
        moved, weights = np.abs(now - weights).max(), now
        if moved < 1e-7:
            break
    return weights


def learn(counted: DataFrame, rounds: int = 100) -> Model:
    """The model of the training texts among the counted ones."""
    head = counted.agg(F.sum(F.when(F.col("train"), F.col("n_tokens"))).alias("total"), F.sum("known").alias("known")).first()
    model = Model(head.total or 0, head.known or 0)
    if not model.total:
        return model
    (context, pair, word), n = histogram(counted, lambda c: (grade(contexts_of(c[0], int(c[0][-1])) - 1), grade(c[1] - 1), grade(c[0] - 1)))
    context, pair, word = graded(context), graded(pair), graded(word)
    each = estimates(context, np.minimum(pair, context), word, model.total - 1, model.vocabulary)
    model.weights = mixture(bucket_of(context), each, n, model.weights, rounds)
    for order in range(3, 1 + sum(c[0] == "c" for c in counted.columns)):
        below = lambda c: np.clip(np.round(-PER_OCTAVE * np.log2(model.chances(c, 1))), 0, CLASSES - 1).astype(np.int64)
        (context, gram, chance), n = histogram(counted, lambda c: (grade(contexts_of(c[order - 2], int(c[0][-1])) - 1), grade(c[order - 1] - 1), below(c)))
        context, gram = graded(context), graded(gram)
        each = np.stack([np.where(context > 0, np.minimum(gram, context) / np.maximum(context, 1), 0.0), 2.0 ** (-chance / PER_OCTAVE)])
        start = np.full((66, 2), 0.5)
        start[0] = (0.0, 1.0)
        model.further.append(mixture(bucket_of(context), each, n, start, rounds)[:, 0])
    return model


def scored(counted: DataFrame, model: Model) -> DataFrame:
    """``doc_id``, ``train``, ``n_tokens``, ``n_known``, ``train_tokens``, ``base_score`` and ``score`` of every row."""
    key = counted.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "train", "n_tokens", "n_known", "train_tokens", "base_score", "score"]
    counts = [c for c in counted.columns if c[0] == "c"]

    def work(batches):
        for batch in batches:
            out = []
            for row in zip(*(batch.column(c).to_pylist() for c in counts)):
                held = [_counts(x) for x in row]
                base = np.log10((held[0] + 1) / (model.total + model.vocabulary + 1)).sum()
                out.append((int((held[0] > 0).sum()), float(base), float(np.log10(model.chances(held)).sum())))
            n_known, base, score = zip(*out) if out else ((),) * 3
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id"), batch.column("train"), batch.column("n_tokens"), pa.array(n_known, pa.int64()), pa.array([model.total] * len(out), pa.int64()),
                    pa.array(base, pa.float64()), pa.array(score, pa.float64()),
                ],
                names,
            )

    return counted.mapInArrow(work, f"doc_id {key}, train boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double")


def score(
    docs: DataFrame, trains, id_col: str = "doc_id", text_col: str = "text", order: int = 2,
    block_bytes: int = 8 << 20, bucket_bytes: int = 64 << 20, buckets: int = 32,
) -> DataFrame:
    """Scores of all documents by the model of those for which ``trains``, from key column to condition, holds."""
    if order < 2:
        raise ValueError("order must be 2 at least")
    counted = materialize(count_tokens(docs, trains, id_col, text_col, order, block_bytes, bucket_bytes, buckets), "token-counts")
    return scored(counted, learn(counted))


def op9_deleted_interpolation(spark, sf_dir):
    """Base and model scores of every document; one fold of seven is held out of training."""
    from curvewright.session import load

    found = score(load(spark, sf_dir, "documents", "doc_id", "text"), lambda key: fold(key, 7) != 2)
    return found.select("doc_id", (~F.col("train")).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
