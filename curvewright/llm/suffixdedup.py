"""Removal of byte strings that start in an earlier document, by external suffix sorting.

A string of ``length`` bytes goes wherever it also starts in a document of smaller key. To sort
every suffix of a corpus together costs many times its size, so two exact steps come first:

*Anchors.* Each window of ``length`` bytes picks the least hash among its ``gram``-byte substrings. Equal windows
pick equal grams, so a window can only repeat where its gram is an anchor in two documents. Blocks of documents
exchange sorted arrays of anchor hashes (see :mod:`blocks`) and learn which of theirs those are. Here a hash has only as
many bits as tell the anchors of a corpus of this size apart; two that fall together make a region more to sort, no more.
*Regions.* The stretch of windows that picked one such anchor is a region. A block sends each distinct region once,
with its smallest key, to the shard of its anchor. Anchors that ``hot`` or more documents share would
make a shard heavy, so their windows travel one by one, each to the shard of its own hash. Either way equal windows reach
one shard: they have one anchor, its count is the whole corpus's and so the same for all blocks, and both deals depend
on bytes of the window alone. ``hot`` therefore moves work and never results.

A shard then sorts the suffixes of all its regions by external induction (:mod:`induced`); windows whose
suffixes share ``length`` bytes are neighbours, and the smallest key among them goes back to the blocks, which
mark and cut what is covered. Texts cross the network once: all three uses of the blocks read one shuffle. A message goes
only where a block has something for a bucket, so messages number no more than anchors or regions do, whatever the
number of blocks and buckets; rows are dealt to blocks by key and text, so no key makes a block of its own.

What a task holds: one block's texts (one text at least) with about 12 bytes for each of theirs, or one shard's
regions with about 40. Tuples and text of a sort spill to the task's own disk; a lost executor's tasks start anew.

Defined results: matches never cross documents; null and empty texts have nothing removed; rows of equal key remove
nothing from each other; a row with a null key is left whole and removes nothing.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.llm.blocks import (
    BASE, BYTE_VALUE, INVERSE, U64, blocked, bucket_edges, count_of, mixed, pack, pack_sorted, powers, relax, span_hashes, text_bytes, unpack, unpack_sorted,
)
from curvewright.llm.columns import utf8
from curvewright.llm.induced import span_hashes_wide, suffix_order
from curvewright.session import ship

SLAB = 1 << 18
PLACE = (1 << 20) - 1
NEVER = np.iinfo(np.int64).max
SCHEMA = "block int, kind int, bucket int, a binary, b binary, c binary"


def before(sizes: np.ndarray) -> np.ndarray:
    """The sum of the sizes before each."""
    return (np.cumsum(sizes) - sizes).astype(np.int64)


def spread(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The positions of all runs, end to end; 32-bit where they fit, as there is one for each byte."""
    total = int(sizes.sum())
    kind = np.int32 if not len(starts) or int(starts.max()) + total < 1 << 31 else np.int64
    out = np.repeat((starts - before(sizes)).astype(kind), sizes)
    out += np.arange(total, dtype=kind)
    return out


def runs_of(data: np.ndarray, starts: np.ndarray, sizes: np.ndarray, step: int = 1 << 14) -> np.ndarray:
    """The bytes of all runs, end to end, gathered some runs at a time."""
    out = np.empty(int(sizes.sum()), np.uint8)
    at = 0
    for lo in range(0, len(starts), step):
        part = data[spread(starts[lo : lo + step], sizes[lo : lo + step])]
        out[at : at + len(part)] = part
        at += len(part)
    return out


def gram_hashes(data: np.ndarray, gram: int) -> np.ndarray:
    """The hash of every ``gram`` bytes of ``data``."""
    prefix = np.zeros(len(data) + 1, U64)
    np.cumsum(BYTE_VALUE[data] * powers(BASE, len(data)), out=prefix[1:], dtype=U64)
    n = max(0, len(data) - gram + 1)
    return mixed((prefix[gram : gram + n] - prefix[:n]) * powers(INVERSE, n))


def sliding_least(keys: np.ndarray, width: int) -> np.ndarray:
    """The least of each ``width`` neighbours, by doubling."""
    span = 1
    while 2 * span <= width:
        keys = np.minimum(keys[:-span], keys[span:])
        span *= 2
    rest = width - span
    return np.minimum(keys[: len(keys) - rest], keys[rest:]) if rest else keys


class Block:
    """The texts of a block end to end, and the runs of windows that share an anchor."""

    def __init__(self, table, length: int, gram: int, bits: int = 64):
        texts = utf8(table.column("text").combine_chunks())
        keys = table.column("doc_id").to_pylist()
        # rows may arrive in another order each time; slabs, and with them runs, must not depend on it
        order = sorted(range(len(keys)), key=lambda i: (keys[i] is None, keys[i] or 0, texts[i]))
        texts, keys = [texts[i] for i in order], [keys[i] for i in order]
        self.order = np.array(order, np.int64)
        self.ids = keys
        self.keys = np.array([NEVER if k is None else k for k in keys], np.int64)
        self.known = np.array([k is not None for k in keys], bool)
        self.sizes = np.array([len(t) for t in texts], np.int64)
        self.starts = before(self.sizes)
        self.data = np.frombuffer(b"".join(texts), np.uint8)
        self.length, self.gram = length, gram
        run_at, run_end, run_hash = [], [], []
        for a, b in self.slabs():
            at, end, hashes = self.runs(a, b)
            run_at.append(at + a)
            run_end.append(end + a)
            run_hash.append(hashes)
        join = lambda parts, kind: np.concatenate(parts) if parts else np.zeros(0, kind)
        self.run_at, self.run_end, self.run_hash = join(run_at, np.int64), join(run_end, np.int64), join(run_hash, U64)
        self.run_doc = np.searchsorted(self.starts, self.run_at, side="right") - 1
        keep = self.known[self.run_doc] if len(self.run_doc) else np.zeros(0, bool)
        self.run_at, self.run_end, self.run_hash, self.run_doc = (x[keep] for x in (self.run_at, self.run_end, self.run_hash, self.run_doc))
        self.anchors, self.anchor_of = np.unique(self.run_hash >> U64(64 - bits), return_inverse=True)

    def slabs(self):
        """Byte ranges that together contain every window; each overlaps the next by one window less a byte."""
        at, n = 0, len(self.data)
        while at + self.length <= n:
            stop = min(n, at + SLAB + self.length - 1)
            yield at, stop
            at += SLAB

    def runs(self, a: int, b: int):
        """Runs of windows within one document and one anchor, as first window, end, and the anchor's hash."""
        data = self.data[a:b]
        n = len(data) - self.length + 1
        hashes = gram_hashes(data, self.gram)
        picked = sliding_least((hashes & ~U64(PLACE)) | np.arange(len(hashes), dtype=U64), self.length - self.gram + 1)[:n] & U64(PLACE)
        place = np.arange(a, a + n)
        doc = np.searchsorted(self.starts, place, side="right") - 1
        inside = place + self.length <= self.starts[doc] + self.sizes[doc]
        fresh = np.ones(n, bool)
        fresh[1:] = (picked[1:] != picked[:-1]) | (doc[1:] != doc[:-1]) | ~inside[:-1]
        at = np.flatnonzero(fresh & inside)
        ends_here = np.flatnonzero(inside & np.concatenate([fresh[1:] | ~inside[1:], [True]])) + 1
        # the picked hashes are small ones; mixed again they are dealt evenly
        return at, ends_here, mixed(hashes[picked[at].astype(np.int64)])

    def documents_by_anchor(self) -> np.ndarray:
        """In how many of the block's documents each anchor is."""
        pairs = np.unique(self.anchor_of.astype(np.int64) * max(1, len(self.keys)) + self.run_doc)
        return np.bincount(pairs // max(1, len(self.keys)), minlength=len(self.anchors)).astype(np.uint32)

    def regions(self, verdict: np.ndarray, buckets: int) -> "Regions":
        return Regions(self, verdict, buckets)


class Regions:
    """What of a block may repeat elsewhere: distinct strings, in shard order, and where each occurs."""

    def __init__(self, block: Block, verdict: np.ndarray, buckets: int):
        of_run = verdict[block.anchor_of] if len(block.anchor_of) else np.zeros(0, np.uint8)
        warm, hot = np.flatnonzero(of_run == 1), np.flatnonzero(of_run == 2)
        n = (block.run_end - block.run_at)[hot]
        window = np.repeat(block.run_at[hot] - before(n), n) + np.arange(n.sum()) if len(hot) else np.zeros(0, np.int64)
        self.at = np.concatenate([block.run_at[warm], window]).astype(np.int64)
        self.windows = np.concatenate([(block.run_end - block.run_at)[warm], np.ones(len(window), np.int64)])
        self.doc = np.concatenate([block.run_doc[warm], np.repeat(block.run_doc[hot], n)]).astype(np.int64)
        size = self.windows + block.length - 1
        order = np.argsort(self.at, kind="stable")
        own = np.empty(len(self.at), U64)
        own[order] = span_hashes_wide(block.data, self.at[order], (self.at + size)[order], span_hashes)
        deal = np.concatenate([block.run_hash[warm], own[len(warm) :]])
        bucket = np.searchsorted(np.array([(k << 64) // buckets for k in range(1, buckets)], U64), deal, side="right")
        order = np.lexsort((block.keys[self.doc], own, bucket))
        new = np.ones(len(order), bool)
        new[1:] = (own[order][1:] != own[order][:-1]) | (bucket[order][1:] != bucket[order][:-1])
        self.which = np.empty(len(order), np.int64)
        self.which[order] = np.cumsum(new) - 1
        first = order[new]
        self.first_at, self.first_size, self.least_key = self.at[first], size[first], block.keys[self.doc[first]]
        self.edges = np.searchsorted(bucket[first], np.arange(buckets + 1))
        self.first_windows = self.windows[first]

    def bytes_of(self, block: Block, a: int, b: int) -> bytes:
        return runs_of(block.data, self.first_at[a:b], self.first_size[a:b]).tobytes()


def _table(rows, names="block kind bucket a b c".split()):
    kinds = (pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary())
    return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*rows)) or [()] * 6, kinds)], names)


def window_minima(strings: np.ndarray, sizes: np.ndarray, keys: np.ndarray, length: int, memory: int) -> np.ndarray:
    """For each window of each string, in order, the least key of any string that has the window."""
    stops = np.cumsum(sizes + 1)
    text = np.zeros(int(stops[-1]) if len(stops) else 0, np.uint8)
    begins = stops - sizes - 1
    fill = np.ones(len(text), bool)
    fill[stops - 1] = False
    text[fill] = strings
    text[fill & (text == 0)] = 255  # no UTF-8 text has this byte; zero ends a string
    counts = sizes - length + 1
    first = before(counts)
    slot = np.full(len(text), -1, np.int32 if len(text) < 1 << 31 else np.int64)
    slot[spread(begins, counts)] = np.arange(counts.sum(), dtype=slot.dtype)
    key_of = np.repeat(keys, counts)
    least = np.empty(len(key_of), np.int64)
    open_slots: list[np.ndarray] = []
    shared = length  # least shared length since the last window

    def close():
        if open_slots:
            group = np.concatenate(open_slots)
            least[group] = key_of[group].min()
            open_slots.clear()

    def take(pos, lcp):
        nonlocal shared
        at = slot[pos]
        held = np.flatnonzero(at >= 0)
        if not len(held):
            shared = min(shared, int(lcp.min()))
            return
        parts = np.concatenate([[0], held + 1])
        tail = parts[-1] == len(lcp)
        mins = np.minimum.reduceat(lcp, parts[:-1] if tail else parts)
        link = mins[: len(held)].copy()
        link[0] = min(int(link[0]), shared)
        shared = length if tail else int(mins[-1])
        at = at[held]
        heads = np.flatnonzero(link < length)
        if not len(heads):
            open_slots.append(at)
            return
        if heads[0]:
            open_slots.append(at[: heads[0]])
        close()
        inner = at[heads[0] : heads[-1]]
        if len(inner):
            least[inner] = np.repeat(np.minimum.reduceat(key_of[inner], heads[:-1] - heads[0]), np.diff(heads))
        open_slots.append(at[heads[-1] :])

    suffix_order(text, length, take, memory)
    close()
    return least


def remove_repeats(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = 50, gram: int = 24, hot: int = 1 << 14,
    block_bytes: int = 8 << 20, shard_bytes: int = 4 << 20, bucket_bytes: int = 128 << 20, buckets: int = 32, memory: int = 16 << 20,
    carry: tuple[str, ...] = (),
) -> DataFrame:
    """``doc_id``, ``n_bytes``, ``spans`` (start and length of every maximal removed run) and ``kept`` bytes of every row, and
    its values of the columns ``carry`` as ``x0``, ``x1`` ....

    Blocks, shards and buckets each stand for so many bytes of text; there are ``buckets`` at least.
    """
    ship(docs.sparkSession)
    size = text_bytes(docs, text_col)
    blocks, shards = count_of(size, block_bytes), count_of(size, shard_bytes)
    buckets = max(buckets, count_of(size, bucket_bytes))
    bits = min(64, max(16, size.bit_length() + 6))
    rows = blocked(docs.withColumn(id_col, docs[id_col].cast("bigint")), blocks, id_col, text_col, carry)
    also = [f for f in rows.schema if f.name[0] == "x"]
    extra = [f.name for f in also]

    def send_anchors(table):
        block = Block(table, length, gram, bits)
        n, edges = block.documents_by_anchor(), bucket_edges(block.anchors, buckets, bits)
        me = table.column("block")[0].as_py()
        return _table([(me, 0, k, pack_sorted(block.anchors[a:b]), pack(n[a:b]), b"") for k, (a, b) in enumerate(zip(edges, edges[1:])) if a < b])

    def judge_anchors(table):
        sent = [unpack_sorted(a) for a in table.column("a").to_pylist()]
        n = np.concatenate([unpack(b, np.uint32) for b in table.column("b").to_pylist()])
        distinct, place = np.unique(np.concatenate(sent), return_inverse=True)
        total = np.bincount(place, weights=n, minlength=len(distinct))
        verdict = (np.where(total >= hot, 2, np.where(total >= 2, 1, 0)).astype(np.uint8))[place]
        back = np.split(verdict, np.cumsum([len(s) for s in sent])[:-1])
        return _table([(m, 0, k, pack(v), b"", b"") for m, k, v in zip(table.column("block").to_pylist(), table.column("bucket").to_pylist(), back)])

    def verdicts(replies):
        back = sorted((k, a) for kind, k, a in zip(*(replies.column(c).to_pylist() for c in ("kind", "bucket", "a"))) if kind == 0)
        return np.concatenate([unpack(a, np.uint8) for _, a in back]) if back else np.zeros(0, np.uint8)

    def send_regions(texts, replies):
        if not texts.num_rows:
            return _table([])
        block = Block(texts, length, gram, bits)
        found = block.regions(verdicts(replies), shards)
        me = texts.column("block")[0].as_py()
        relax()
        return _table([
            (me, 1, k, pa.compress(found.bytes_of(block, a, b), codec="zstd", asbytes=True), pack(found.first_size[a:b].astype(np.uint16)), pack(found.least_key[a:b]))
            for k, (a, b) in enumerate(zip(found.edges, found.edges[1:])) if a < b
        ])

    def sort_regions(table):
        sizes = [unpack(b, np.uint16).astype(np.int64) for b in table.column("b").to_pylist()]
        keys = np.concatenate([unpack(c, np.int64) for c in table.column("c").to_pylist()])
        data, at = np.empty(sum(int(s.sum()) for s in sizes), np.uint8), 0
        for a, s in zip(table.column("a"), sizes):
            n = int(s.sum())
            data[at : at + n] = np.frombuffer(pa.decompress(a.as_buffer(), n, codec="zstd"), np.uint8)
            at += n
        size = np.concatenate(sizes)
        counts = size - length + 1
        begins = before(size)
        # a region that several blocks sent is sorted once, with its smallest key
        own = span_hashes_wide(data, begins, begins + size, span_hashes)
        order = np.lexsort((keys, own))
        new = np.ones(len(order), bool)
        new[1:] = own[order][1:] != own[order][:-1]
        which = np.empty(len(order), np.int64)
        which[order] = np.cumsum(new) - 1
        first = order[new]
        distinct = runs_of(data, begins[first], size[first])
        del data, own, order, new
        relax()
        least = window_minima(distinct, size[first], keys[first], length, memory)
        from_ = before(counts[first])[which] if len(first) else which
        out = []
        at = 0
        for me, k, s in zip(table.column("block").to_pylist(), table.column("bucket").to_pylist(), sizes):
            n = counts[at : at + len(s)]
            out.append((me, 1, k, pack(least[spread(from_[at : at + len(s)], n)]), b"", b""))
            at += len(s)
        relax()
        return _table(out)

    def cut(texts, replies):
        names = ["doc_id", "n_bytes", "spans", "kept", *extra]
        span = pa.struct([("start", pa.int64()), ("length", pa.int64())])
        if not texts.num_rows:
            kinds = [texts.schema.field(c).type for c in extra]
            return pa.Table.from_arrays([pa.array([], t) for t in (pa.int64(), pa.int64(), pa.list_(span), pa.binary(), *kinds)], names)
        block = Block(texts, length, gram, bits)
        found = block.regions(verdicts(replies), shards)
        back = sorted((k, a) for kind, k, a in zip(*(replies.column(c).to_pylist() for c in ("kind", "bucket", "a"))) if kind == 1)
        least = np.concatenate([unpack(a, np.int64) for _, a in back]) if back else np.zeros(0, np.int64)
        from_ = before(found.first_windows)
        n = found.windows
        ahead = before(n)
        step = np.arange(n.sum()) - np.repeat(ahead, n) if len(n) else np.zeros(0, np.int64)
        window = np.repeat(found.at, n) + step
        goes = least[np.repeat(from_[found.which], n) + step] < np.repeat(block.keys[found.doc], n) if len(n) else np.zeros(0, bool)
        gone = window[goes]
        size = len(block.data)
        step = np.bincount(gone, minlength=size + 1)
        step -= np.bincount(gone + length, minlength=size + 1)
        covered = np.cumsum(step, out=step)[:size] > 0
        del window, goes, gone, step, least
        head = np.zeros(size, bool)
        head[block.starts[block.sizes > 0]] = True
        begin = np.flatnonzero(covered & (head | ~np.concatenate([[False], covered[:-1]]))) if size else np.zeros(0, np.int64)
        end = np.flatnonzero(covered & np.concatenate([head[1:] | ~covered[1:], [True]])) + 1 if size else np.zeros(0, np.int64)
        of = np.searchsorted(block.starts, begin, side="right") - 1
        # equal starts belong to empty texts before the one that has bytes, which is the last of them
        offsets = np.searchsorted(of, np.arange(len(block.keys) + 1))
        spans = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.StructArray.from_arrays([pa.array(begin - block.starts[of], pa.int64()), pa.array(end - begin, pa.int64())], ["start", "length"]))
        relax()
        kept = [block.data[a : a + s][~covered[a : a + s]].tobytes() for a, s in zip(block.starts.tolist(), block.sizes.tolist())]
        return pa.Table.from_arrays([pa.array(block.ids, pa.int64()), pa.array(block.sizes, pa.int64()), spans, pa.array(kept, pa.binary()), *(texts.column(c).take(pa.array(block.order)) for c in extra)], names)

    texts = rows.groupBy("block")
    anchors = texts.applyInArrow(send_anchors, SCHEMA)
    judged = anchors.groupBy("bucket").applyInArrow(judge_anchors, SCHEMA)
    regions = texts.cogroup(judged.groupBy("block")).applyInArrow(send_regions, SCHEMA)
    sorted_ = regions.groupBy("bucket").applyInArrow(sort_regions, SCHEMA)
    replies = judged.unionByName(sorted_)
    return texts.cogroup(replies.groupBy("block")).applyInArrow(cut, ", ".join(["doc_id bigint, n_bytes bigint, spans array<struct<start:bigint,length:bigint>>, kept binary", *(f"{f.name} {f.dataType.simpleString()}" for f in also)]))


def op3_suffix_array_dedup(spark, sf_dir):
    """Every document without the 50-byte strings that start in an earlier one."""
    from curvewright.session import load

    found = remove_repeats(load(spark, sf_dir, "documents", "doc_id", "text"))
    return found.select(
        "doc_id", "n_bytes", (F.col("n_bytes") - F.octet_length("kept")).cast("long").alias("n_removed"),
        F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"),
    )
