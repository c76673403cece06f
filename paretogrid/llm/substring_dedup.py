"""Substring dedup by fixed-block anchors.

A window of ``WINDOW`` words contains, wherever it lies, a whole aligned block of
``BLOCK`` words of its document (2 * BLOCK - 1 <= WINDOW).  So:

1. Anchors.  Every aligned block of every document is indexed by hash, and every
   rolling window of BLOCK words of every document probes the index.  Both sides travel
   packed: within a slice of text, equal hashes are sent once, sorted by hash, and cut
   into hash ranges, one bucket each.  A bucket reports the probes and blocks whose hash
   occurs in two documents.  A hash that two documents of one slice share is settled
   there, so a hot block sends one entry for each slice, not for each document.
2. Extension.  Around each anchor, every window of WINDOW words that contains it is
   identified by 96 bits of hash, and the smallest doc_id that holds it is found, again
   by hash bucket.  A window whose smallest holder is an earlier document is a repeat,
   runs of them are the maximal exact repeats, and their words go.

No pairs of documents are formed, and a window that many documents of a task share goes on
for the earliest of them only.

Anchors and repeats return to the texts by doc_id.  They are broadcast as arrays when
their measured size is at most ``BROADCAST_BYTES`` and joined by a shuffle beyond that.

Defined results: a null text has no words; a null doc_id is treated as larger than all
others and never as an earlier document than itself; rows that repeat a doc_id are taken
for copies of one document, so none of them is earlier than another; a text of fewer than WINDOW words
loses nothing; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..functions.runtime import cut, ship
from .base import column_array, map_chunks, ragged
from .textkernel import SPACED, Words, grams, inside, joined, mix, tokenize

WINDOW = 50
BLOCK = 25
#: Words of rolling windows in a hash bucket; sets the number of buckets.
BUCKET_WINDOWS = 3_000_000
#: Windows that a task gathers before it packs them.
FLUSH_WINDOWS = 2_000_000
BROADCAST_BYTES = 48_000_000
NO_ID = np.iinfo(np.int64).max

_U = np.uint64


def _pack(a: np.ndarray, kind) -> bytes:
    """Byte planes of an integer array, compressed."""
    a = np.ascontiguousarray(a, dtype=kind)
    planes = a.view(np.uint8).reshape(len(a), a.dtype.itemsize).T.copy()
    return pa.compress(planes.tobytes(), codec="zstd", asbytes=True)


def _unpack(b: bytes, n: int, kind) -> np.ndarray:
    size = np.dtype(kind).itemsize
    planes = np.frombuffer(pa.decompress(b, n * size, codec="zstd"), dtype=np.uint8).reshape(size, n)
    return planes.T.copy().view(kind).reshape(n)


def _deltas(h: np.ndarray) -> np.ndarray:
    return np.diff(h, prepend=_U(0))


def _ids(column: pa.Array) -> np.ndarray:
    return column.fill_null(NO_ID).to_numpy(zero_copy_only=False).astype(np.int64)


def _bucket_cuts(h: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Non-empty hash ranges of sorted hashes: (bucket numbers, boundaries)."""
    which = ((h >> _U(32)) * _U(buckets)) >> _U(32)
    first = np.flatnonzero(np.append(True, which[1:] != which[:-1])) if len(h) else np.empty(0, dtype=np.int64)
    return which[first].astype(np.int64), np.append(first, len(h))


def _runs(sorted_values: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.append(True, sorted_values[1:] != sorted_values[:-1])) if len(sorted_values) else np.empty(0, dtype=np.int64)


def _shared(h: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of entries sorted by hash: (run starts, run number of each entry, does the run hold two documents)."""
    first = _runs(h)
    run = np.zeros(len(h), dtype=np.int64)
    run[first[1:]] = 1
    run = np.cumsum(run)
    if not len(h):
        return first, run, np.empty(0, dtype=bool)
    return first, run, np.minimum.reduceat(doc, first) != np.maximum.reduceat(doc, first)


PACKET = "bucket bigint, n bigint, hashes binary, docs binary, spots binary, ids array<bigint>"


class _Gather:
    """Collects entries of many slices, so that a packet holds more than one slice's share."""

    def __init__(self, columns: int):
        self.ids: list = []
        self.columns: list[list[np.ndarray]] = [[] for _ in range(columns)]
        self.size = self.texts = 0

    def add(self, ids: np.ndarray, text: np.ndarray, *columns: np.ndarray) -> None:
        self.ids.append(ids)
        for have, new in zip(self.columns, (text + self.texts, *columns), strict=True):
            have.append(new)
        self.texts += len(ids)
        self.size += len(text)

    def take(self) -> tuple[np.ndarray, list[np.ndarray]]:
        out = np.concatenate(self.ids), [np.concatenate(c) for c in self.columns]
        self.__init__(len(self.columns))
        return out


class _AnchorProbe:
    """Packets of aligned blocks and rolling windows; ``spot`` is position * 2 + aligned."""

    def __init__(self, buckets: int, block: int, flush: int):
        self.buckets, self.block, self.flush, self.have = buckets, block, flush, _Gather(3)

    def __call__(self, kept, data, at) -> Iterator[list]:
        w = tokenize(data, at, SPACED)
        g = grams(w.hashes(), self.block)
        p = np.flatnonzero(inside(w.first, self.block))
        text = w.text_of()[p]
        # 48 bits travel; the confirmation uses 96 others.
        self.have.add(_ids(kept[0]), text, g[p] & ~_U(0xFFFF), (p - w.first[text]).astype(np.int32))
        if self.have.size >= self.flush:
            yield from self.finish()

    def finish(self) -> Iterator[list]:
        if not self.have.size:
            return
        ids, (text, h, spot) = self.have.take()
        order = np.argsort(h, kind="stable")
        h, text, spot = h[order], text[order], spot[order]
        aligned = spot % self.block == 0
        first, run, two = _shared(h, ids[text])
        # Settled here: a hash in two documents at hand, one of them aligned, marks all its entries.
        two &= np.logical_or.reduceat(aligned, first)
        settled = two[run]
        if settled.any():
            for row in _span_packets(ids[text[settled]], spot[settled].astype(np.int64), spot[settled].astype(np.int64) + self.block, self.buckets):
                yield [[-1 - row[0]], [row[1]], [row[2]], [row[3]], [row[4]], [[]]]
            # Every unsettled entry goes on; of a settled hash one, an aligned one.
            rank = np.lexsort((~aligned, h))
            h, text, spot, aligned, settled = (x[rank] for x in (h, text, spot, aligned, settled))
        lead = np.append(True, (h[1:] != h[:-1]) | ~settled[1:])
        h, text, spot, aligned = h[lead], text[lead], spot[lead], aligned[lead]
        numbers, cuts = _bucket_cuts(h, self.buckets)
        for b, i, j in zip(numbers.tolist(), cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            used, local = np.unique(text[i:j], return_inverse=True)
            yield [[b], [j - i], [_pack(_deltas(h[i:j]), _U)], [_pack(local, np.uint32)], [_pack(spot[i:j] * 2 + aligned[i:j], np.uint32)], [ids[used]]]


def _bucket_rows(batches: Iterator[pa.RecordBatch], extra: int = 0):
    """All packets of a bucket as (hash, doc id, spot, other columns)."""
    hashes, docs, spots, others = [], [], [], [[] for _ in range(extra)]
    for batch in batches:
        for r in batch.to_pylist():
            n = r["n"]
            hashes.append(np.cumsum(_unpack(r["hashes"], n, _U)))
            docs.append(np.array([NO_ID if x is None else x for x in r["ids"]], dtype=np.int64)[_unpack(r["docs"], n, np.uint32)])
            spots.append(_unpack(r["spots"], n, np.uint32).astype(np.int64))
            for k in range(extra):
                others[k].append(_unpack(r[f"x{k}"], n, np.uint32))
    return [np.concatenate(x) if x else np.empty(0, dtype=np.int64) for x in (hashes, docs, spots, *others)]


def _spans_by_doc(doc: np.ndarray, start: np.ndarray, end: np.ndarray):
    """Union of spans for each document: columns doc_id, starts, ends."""
    order = np.lexsort((start, doc))
    doc, start, end = doc[order], start[order], end[order]
    if not len(doc):
        return None
    first = _runs(doc)
    number = np.zeros(len(doc), dtype=np.int64)
    number[first[1:]] = 1
    number = np.cumsum(number)
    far = int(end.max()) + 1
    reach = np.maximum.accumulate(end + number * far) - number * far
    fresh = np.append(True, (doc[1:] != doc[:-1]) | (start[1:] > reach[:-1]))
    at = np.flatnonzero(fresh)
    stop = reach[np.append(at[1:], len(doc)) - 1]
    owner = doc[at]
    first = _runs(owner)
    sizes = np.diff(np.append(first, len(owner)))
    return [owner[first], ragged(start[at], sizes), ragged(stop, sizes)]


SPANS = "doc_id bigint, starts array<bigint>, ends array<bigint>"


SPAN_PACKET = "shard bigint, n bigint, docs binary, starts binary, ends binary"


def _span_packets(doc: np.ndarray, start: np.ndarray, end: np.ndarray, shards: int) -> Iterator[list]:
    """Spans sorted by document, a packed row for each shard of documents."""
    if not len(doc):
        return
    shard = (mix(doc.view(_U), 3) % _U(shards)).astype(np.int64)
    order = np.lexsort((start, doc, shard))
    shard, doc, start, end = shard[order], doc[order], start[order], end[order]
    first = _runs(shard)
    for i, j in zip(first.tolist(), np.append(first[1:], len(shard)).tolist(), strict=True):
        yield [int(shard[i]), j - i, _pack(_deltas(doc[i:j].view(_U)), _U), _pack(start[i:j], np.uint32), _pack(end[i:j], np.uint32)]


_SPAN_PACKET_KINDS = pa.schema([("shard", pa.int64()), ("n", pa.int64()), ("docs", pa.binary()), ("starts", pa.binary()), ("ends", pa.binary())])
_SPANS_KINDS = pa.schema([("doc_id", pa.int64()), ("starts", pa.list_(pa.int64())), ("ends", pa.list_(pa.int64()))])


def _row_batch(row: list) -> pa.RecordBatch:
    kinds = _SPAN_PACKET_KINDS
    return pa.RecordBatch.from_arrays([column_array([v], f.type) for v, f in zip(row, kinds, strict=True)], names=kinds.names)


def _anchors_of_bucket(block: int, shards: int):
    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if key[0].as_py() < 0:  # settled before: pass on
            for batch in batches:
                for r in batch.to_pylist():
                    yield _row_batch([-1 - r["bucket"], r["n"], r["hashes"], r["docs"], r["spots"]])
            return
        h, doc, spot = _bucket_rows(batches)
        order = np.argsort(h, kind="stable")
        h, doc, spot = h[order], doc[order], spot[order]
        first, number, two = _shared(h, doc)
        if not len(h):
            return
        two &= np.logical_or.reduceat((spot & 1) == 1, first)
        live = two[number]
        for row in _span_packets(doc[live], spot[live] >> 1, (spot[live] >> 1) + block, shards):
            yield _row_batch(row)

    return run


def _merge_spans(packets: DataFrame) -> DataFrame:
    """One row for each doc_id, spans united."""

    def unite(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = _SPANS_KINDS
        found = []
        for batch in batches:
            for r in batch.to_pylist():
                n = r["n"]
                found.append((np.cumsum(_unpack(r["docs"], n, _U)).view(np.int64), _unpack(r["starts"], n, np.uint32).astype(np.int64), _unpack(r["ends"], n, np.uint32).astype(np.int64)))
        made = _spans_by_doc(*(np.concatenate(x) for x in zip(*found, strict=True)))
        if made:
            table = pa.RecordBatch.from_arrays([column_array(v, f.type) for v, f in zip(made, kinds, strict=True)], names=kinds.names)
            for i in range(0, table.num_rows, 10_000):
                yield table.slice(i, 10_000)

    return packets.groupBy("shard").applyInArrow(unite, SPANS)


class _SpanTable:
    """Spans by doc_id as flat arrays, for a broadcast of checked size."""

    def __init__(self, table: pa.Table):
        table = table.sort_by("doc_id")
        self.doc = table.column("doc_id").to_numpy().astype(np.int64)
        s, e = table.column("starts").combine_chunks(), table.column("ends").combine_chunks()
        if isinstance(s, pa.ChunkedArray):
            s, e = pa.concat_arrays(s.chunks), pa.concat_arrays(e.chunks)
        self.at = np.concatenate([[0], np.cumsum(s.value_lengths().to_numpy(zero_copy_only=False))]).astype(np.int64)
        self.start, self.end = s.flatten().to_numpy().astype(np.int32), e.flatten().to_numpy().astype(np.int32)

    def of(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row number, start, end) of all spans of the given rows."""
        i = np.searchsorted(self.doc, ids)
        rows = np.flatnonzero((i < len(self.doc)) & (self.doc[np.minimum(i, len(self.doc) - 1)] == ids)) if len(self.doc) else np.empty(0, dtype=np.int64)
        i = i[rows]
        n = self.at[i + 1] - self.at[i]
        take = np.repeat(self.at[i] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        return np.repeat(rows, n), self.start[take].astype(np.int64), self.end[take].astype(np.int64)


def _with_spans(docs: DataFrame, doc_id: str, text: str, spans: DataFrame, limit: int):
    """(texts with any further columns, how to get their spans from a slice).

    Spans are broadcast if their size, measured first, is at most ``limit`` bytes.
    """
    size = spans.agg(F.sum(F.size("starts") * 8 + 16)).first()[0] or 0
    source = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).alias("text"))
    if size <= limit:
        shared = docs.sparkSession.sparkContext.broadcast(_SpanTable(spans.toArrow()))
        return source, ["doc_id"], lambda kept: shared.value.of(_ids(kept[0]))

    def from_columns(kept):
        s = kept[1].fill_null([]) if kept[1].null_count else kept[1]
        e = kept[2].fill_null([]) if kept[2].null_count else kept[2]
        n = s.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
        return np.repeat(np.arange(len(n)), n), s.flatten().to_numpy().astype(np.int64), e.flatten().to_numpy().astype(np.int64)

    keyed = spans.withColumnRenamed("doc_id", "span_id")
    met = source.join(keyed, F.coalesce(source["doc_id"], F.lit(NO_ID)) == keyed["span_id"], "left")
    return met.select("doc_id", "starts", "ends", "text"), ["doc_id", "starts", "ends"], from_columns


def _marks(n: int, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    edge = np.zeros(n + 1, dtype=np.int64)
    np.add.at(edge, np.minimum(start, n), 1)
    np.add.at(edge, np.minimum(end, n), -1)
    return np.cumsum(edge[:-1]) > 0


WINDOW_PACKET = PACKET + ", x0 binary"


class _WindowProbe:
    """Packets of the WINDOW-word windows that contain an anchor."""

    def __init__(self, spans_of, buckets: int, window: int, block: int, flush: int):
        self.spans_of, self.buckets, self.window, self.block, self.flush, self.have = spans_of, buckets, window, block, flush, _Gather(4)

    def __call__(self, kept, data, at) -> Iterator[list]:
        row, start, end = self.spans_of(kept)
        if not len(row):
            return
        w = tokenize(data, at, SPACED)
        ok = inside(w.first, self.window)
        if not len(ok):
            return
        # A span unites anchors: windows that start within reach of it contain one of its blocks, or harmlessly none.
        s = np.maximum(w.first[row] + start - (self.window - self.block), w.first[row])
        e = w.first[row] + end - self.block + 1
        p = np.flatnonzero(_marks(len(w.start), s, e)[: len(ok)] & ok)
        words, text = w.hashes(), w.text_of()[p]
        self.have.add(_ids(kept[0]), text, grams(words, self.window)[p], (p - w.first[text]).astype(np.int32), (grams(words, self.window, 9)[p] >> _U(32)).astype(np.uint32))
        if self.have.size >= self.flush:
            yield from self.finish()

    def finish(self) -> Iterator[list]:
        if not self.have.size:
            return
        ids, (text, h, spot, check) = self.have.take()
        order = np.lexsort((check, h))
        text, h, spot, check = text[order], h[order], spot[order], check[order]
        # Settled here: what an earlier document at hand holds is a repeat, wherever else it is.
        doc, first = ids[text], np.flatnonzero(np.append(True, (h[1:] != h[:-1]) | (check[1:] != check[:-1])))
        late = doc > np.repeat(np.minimum.reduceat(doc, first), np.diff(np.append(first, len(h))))
        for row in _span_packets(doc[late], spot[late].astype(np.int64), spot[late].astype(np.int64) + self.window, self.buckets):
            yield [[-1 - row[0]], [row[1]], [row[2]], [row[3]], [row[4]], [[]], [None]]
        text, h, spot, check = text[~late], h[~late], spot[~late], check[~late]
        numbers, cuts = _bucket_cuts(h, self.buckets)
        for b, i, j in zip(numbers.tolist(), cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            used, local = np.unique(text[i:j], return_inverse=True)
            yield [[b], [j - i], [_pack(_deltas(h[i:j]), _U)], [_pack(local, np.uint32)], [_pack(spot[i:j], np.uint32)], [ids[used]], [_pack(check[i:j], np.uint32)]]


def _repeats_of_bucket(window: int, shards: int):
    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if key[0].as_py() < 0:  # settled before: pass on
            for batch in batches:
                for r in batch.to_pylist():
                    yield _row_batch([-1 - r["bucket"], r["n"], r["hashes"], r["docs"], r["spots"]])
            return
        h, doc, spot, check = _bucket_rows(batches, 1)
        if not len(h):
            return
        order = np.lexsort((check, h))
        h, doc, spot, check = h[order], doc[order], spot[order], check[order]
        first = np.flatnonzero(np.append(True, (h[1:] != h[:-1]) | (check[1:] != check[:-1])))
        least = np.repeat(np.minimum.reduceat(doc, first), np.diff(np.append(first, len(h))))
        late = doc > least
        for row in _span_packets(doc[late], spot[late], spot[late] + window, shards):
            yield _row_batch(row)

    return run


def repeated_spans(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", window: int = WINDOW, block: int = BLOCK, bucket_windows: int = BUCKET_WINDOWS, flush: int = FLUSH_WINDOWS, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """Maximal exact repeats of an earlier document: doc_id, starts, ends (words, end exclusive)."""
    if 2 * block - 1 > window:
        raise ValueError("a window must contain a whole aligned block: 2 * block - 1 <= window")
    spark = docs.sparkSession
    ship(spark)
    source = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).alias("text"))
    bytes_ = source.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(8, -(-bytes_ // (6 * bucket_windows)))
    packets = map_chunks(source, "text", ["doc_id"], PACKET, lambda: _AnchorProbe(buckets, block, flush))
    anchors = cut(_merge_spans(packets.groupBy("bucket").applyInArrow(_anchors_of_bucket(block, buckets), SPAN_PACKET)))
    around, keep, spans_of = _with_spans(docs, doc_id, text, anchors, broadcast_bytes)
    windows = map_chunks(around, "text", keep, WINDOW_PACKET, lambda: _WindowProbe(spans_of, buckets, window, block, flush))
    return _merge_spans(windows.groupBy("bucket").applyInArrow(_repeats_of_bucket(window, buckets), SPAN_PACKET))


def _cleaner(spans_of, with_text: bool):
    def kernel_for(kept, data, at):
        w: Words = tokenize(data, at, SPACED)
        row, start, end = spans_of(kept)
        gone = _marks(len(w.start), w.first[row] + start, np.minimum(w.first[row] + end, w.first[row + 1])) if len(row) else np.zeros(len(w.start), dtype=bool)
        kept_bytes, cuts = joined(w, ~gone)
        view = kept_bytes.tobytes()
        pieces = [view[a:b] for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]
        removed = np.bincount(w.text_of()[gone], minlength=w.texts)
        last = pa.array([p.decode("utf-8", "replace") for p in pieces]) if with_text else pa.array([hashlib.sha256(p).hexdigest() for p in pieces])
        yield [kept[0], w.counts, removed, last]

    return kernel_for


def drop_repeats(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", digest: bool = False, broadcast_bytes: int = BROADCAST_BYTES, **options) -> DataFrame:
    """One row for each document row: doc_id, n_words, n_removed, and the kept words joined by one space.

    ``digest`` gives their SHA-256 (kept_sha256) in place of the text (kept_text).
    """
    spans = cut(repeated_spans(docs, doc_id=doc_id, text=text, broadcast_bytes=broadcast_bytes, **options))
    source, keep, spans_of = _with_spans(docs, doc_id, text, spans, broadcast_bytes)
    out = f"doc_id bigint, n_words bigint, n_removed bigint, {'kept_sha256' if digest else 'kept_text'} string"
    return map_chunks(source, "text", keep, out, lambda: _cleaner(spans_of, not digest))


