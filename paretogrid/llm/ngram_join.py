"""N-gram Jaccard join by token-combination prefixes.

A document is the set of its 4-word shingles.  Shingles are ordered from rare to
frequent by a sketch of fixed size that counts them over all documents.  Two sets that
link share at least ``ceil(t * size)`` shingles, so a document may miss at most
``size - ceil(t * size)``; its prefix is the shortest start of its order whose
signatures cannot all be missed.  A rare shingle is a signature by itself.  Frequent
shingles are dealt by hash into parts and every pair within a part is a signature: a
part of c shingles survives c - 2 misses, so the prefix is extended by one shingle for
each part in use.  The number of parts depends on the size's octave only, and a
document signs for each octave that a partner may have.

Equal sets are one node.  Nodes that share a signature are candidates; a parity bitmap
bounds the symmetric difference from below, which drops most of them without loss, and
the full sets decide the rest.  Links are sought in three passes: every node with its most
frequent hub; then with the closest, by bitmap, of the nodes of other components that
share a signature; then with all of those.  For the last pass a bucket of signatures gives
only as many candidate pairs as hold its nodes together, their groups get their full sets
once, and a task gives only links that join components.  So no step has more rows than
nodes in buckets, whatever the number of pairs, and the components are exact.  A set is
named by a 64-bit hash.

Groups stay small: within a slice of text the nodes of one signature meet there and
only the least goes on, so a signature sends one entry for each slice.

Defined results: a null or wordless text has an empty set and is its own component; a
null doc_id is never the least; equal rows are linked; an empty table gives none.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from ..functions.runtime import cut, cut_table, release, ship
from .base import column_array, give_back, map_chunks, schema_of
from .components import components
from .substring_dedup import _bucket_cuts, _deltas, _pack, _runs, _unpack
from .textkernel import SPACED, grams, inside, mix, tokenize

SHINGLE = 4
SKETCH_BITS = 22
SKETCH_BLOCKS = 64
BUCKET_ENTRIES = 1_000_000
#: Signatures that a task gathers before it packs them.
FLUSH_ENTRIES = 1_000_000
#: Cells of a parity bitmap: at least two for each shingle, between these.
BITMAP, WIDEST_BITMAP = 1024, 65_536
FILTER_BITS = 26
#: Nodes of a component that is met by a broadcast.
HOT_NODES = 100_000

_U = np.uint64


def sort_within(values: np.ndarray, at: np.ndarray) -> None:
    """Sort each stretch between boundaries in place."""
    for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        values[a:b].sort()


def chosen_texts(data: np.ndarray, at: np.ndarray, mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and boundaries of some of the texts."""
    parts = [data[at[k] : at[k + 1]] for k in np.flatnonzero(mask).tolist()]
    return (np.concatenate(parts) if parts else np.empty(0, dtype=np.uint8)), np.concatenate([[0], np.cumsum([len(p) for p in parts], dtype=np.int64)])


class _Sets:
    """Distinct shingles of each text of a slice, sorted by hash."""

    def __init__(self, data, at, shingle: int):
        w = tokenize(data, at, SPACED, True)
        h, words = w.hashes(), w.counts
        g = grams(h, shingle)
        p = np.flatnonzero(inside(w.first, shingle))
        text, g = w.text_of()[p], g[p]
        for n in range(1, shingle):  # the whole sequence as one
            few = np.flatnonzero(words == n)
            if len(few):
                text = np.concatenate([text, few])
                g = np.concatenate([g, grams(h, n, n)[w.first[few]]])
        if len(g) and np.any(text[1:] < text[:-1]):
            order = np.argsort(text, kind="stable")
            text, g = text[order], g[order]
        sort_within(g, np.searchsorted(text, np.arange(w.texts + 1)))
        fresh = np.append(True, (text[1:] != text[:-1]) | (g[1:] != g[:-1])) if len(g) else np.empty(0, dtype=bool)
        self.text, self.g, self.texts = text[fresh], g[fresh], w.texts
        self.n = np.bincount(self.text, minlength=w.texts)
        self.at = np.concatenate([[0], np.cumsum(self.n)])

    def key(self) -> np.ndarray:
        """A 64-bit hash of each set."""
        run = np.concatenate([[_U(0)], np.cumsum(mix(self.g, 5))])
        return mix((run[self.at[1:]] - run[self.at[:-1]]) ^ self.n.astype(_U), 6).view(np.int64)

    def bitmaps(self) -> pa.Array:
        """Parity of the number of shingles in each cell, packed; the wider of two is folded to meet the other."""
        width = np.clip(1 << np.ceil(np.log2(np.maximum(2 * self.n, 1))).astype(np.int64), BITMAP, WIDEST_BITMAP)
        out: list[bytes] = [b""] * self.texts
        for w in np.unique(width).tolist():
            own = np.flatnonzero(width == w)
            place = np.full(self.texts, -1)
            place[own] = np.arange(len(own))
            mine = place[self.text] >= 0
            cell = ((self.g[mine] >> _U(40)) % _U(w)).astype(np.int64)
            for a in range(0, len(own), max(1, (1 << 22) // w)):  # blocks of bounded size
                z = min(len(own), a + max(1, (1 << 22) // w))
                at = place[self.text[mine]]
                here = (at >= a) & (at < z)
                odd = np.bincount((at[here] - a) * w + cell[here], minlength=(z - a) * w) & 1
                for k, row in zip(own[a:z].tolist(), np.packbits(odd.astype(bool).reshape(z - a, w), axis=1), strict=True):
                    out[k] = row.tobytes()
        return pa.array(out, type=pa.binary())


def _folded(rows: np.ndarray, words: int) -> np.ndarray:
    """Bitmaps (rows of 64-bit words) folded to fewer words: a cell's number modulo the new width."""
    while rows.shape[1] > words:
        half = rows.shape[1] // 2
        rows = rows[:, :half] ^ rows[:, half:]
    return rows


class _Bitmaps:
    """Bitmaps of several widths, and least symmetric differences between them."""

    def __init__(self, packed: list[bytes]):
        self.packed = packed
        self.words = np.array([len(b) // 8 for b in packed], dtype=np.int64)
        self.at: dict[int, tuple[np.ndarray, np.ndarray]] = {}

    def _of_width(self, words: int) -> tuple[np.ndarray, np.ndarray]:
        """(bitmaps folded to this width, the row of each set at least as wide)."""
        if words not in self.at:
            row, parts, have = np.full(len(self.packed), -1), [], 0
            for w in np.unique(self.words[self.words >= words]).tolist():
                own = np.flatnonzero(self.words == w)
                row[own] = have + np.arange(len(own))
                have += len(own)
                parts.append(_folded(np.frombuffer(b"".join([self.packed[k] for k in own.tolist()]), dtype=_U).reshape(len(own), w), words))
            self.at[words] = np.concatenate(parts), row
        return self.at[words]

    def apart(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        width = np.minimum(self.words[x], self.words[y])
        out = np.zeros(len(x), dtype=np.int64)
        for w in np.unique(width).tolist():
            here = np.flatnonzero(width == w)
            bits, row = self._of_width(w)
            step = max(1, (1 << 22) // w)
            for a in range(0, len(here), step):
                k = here[a : a + step]
                out[k] = np.bitwise_count(bits[row[x[k]]] ^ bits[row[y[k]]]).sum(axis=1, dtype=np.int64)
        return out


BASE = "doc_id bigint, row_key bigint, n bigint, node bigint, bitmap binary, block int, counts binary"


class _Base:
    """A row for each text, and at the end the task's share of the sketch in blocks."""

    def __init__(self, shingle: int):
        self.shingle, self.cells = shingle, np.zeros(1 << SKETCH_BITS, dtype=np.int32)

    def __call__(self, kept, data, at):
        s = _Sets(data, at, self.shingle)
        np.add.at(self.cells, (s.g >> _U(64 - SKETCH_BITS)).astype(np.int64), 1)
        none = pa.nulls(s.texts)
        yield [kept[0], kept[1], s.n, s.key(), s.bitmaps(), none, none]

    def finish(self):
        none = [None]
        for b, part in enumerate(np.split(self.cells, SKETCH_BLOCKS)):
            if part.any():
                yield [none, none, none, none, none, [b], [_pack(part, np.uint64)]]


def _sketch(base: DataFrame) -> np.ndarray:
    """Document frequencies by cell on a scale of four steps an octave, then the least frequent value.

    ``1 << SKETCH_BITS`` bytes whatever the input.
    """
    size = (1 << SKETCH_BITS) // SKETCH_BLOCKS
    kinds = pa.schema([("block", pa.int32()), ("counts", pa.binary())])

    def add(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size, dtype=np.uint64)
        for batch in batches:
            for c in batch.column(1):
                total += _unpack(c.as_py(), size, np.uint64)
        yield pa.RecordBatch.from_pylist([{"block": key[0].as_py(), "counts": _pack(total, np.uint64)}], schema=kinds)

    blocks = base.where("block IS NOT NULL").select("block", "counts").groupBy("block").applyInArrow(add, "block int, counts binary").collect()
    total = sum(int(_unpack(bytes(r.counts), size, np.uint64).sum()) for r in blocks)
    scaled = np.zeros((1 << SKETCH_BITS) + 1, dtype=np.uint8)
    for r in blocks:
        scaled[r.block * size : (r.block + 1) * size] = np.minimum(np.round(4 * np.log2(_unpack(bytes(r.counts), size, np.uint64) + 1.0)), 254)
    scaled[-1] = min(int(np.ceil(4 * np.log2(4 * total / (1 << SKETCH_BITS) + 64))), 255)
    return scaled


@dataclass(frozen=True)
class Threshold:
    """Sets link when den * |A & B| >= num * |A | B|."""

    num: int = 85
    den: int = 100

    def shared(self, n):
        """Shingles that any partner of a set of n must share with it."""
        return -(-self.num * n // self.den)

    @property
    def least(self) -> int:
        """Shingles of the smallest set that can link to another that differs."""
        return -(-self.num // (self.den - self.num))

    def may_link(self, apart, total):
        """Can two sets of ``total`` shingles together, ``apart`` or more of them in one only, link?"""
        return apart * (self.den + self.num) <= (self.den - self.num) * total


def octave(n: int) -> int:
    return max(n.bit_length() - 3, 0)


def combination_signatures(rare: np.ndarray, frequent: np.ndarray, n: int, t: Threshold = Threshold()) -> np.ndarray:
    """Signatures of a set of n shingles, given its rare and frequent ones in the common order.

    Used when the rare ones alone do not fill the prefix.
    """
    need = n - t.shared(n) + 1
    out = [mix(rare, 21)]
    need -= len(rare)
    part_hash = mix(frequent, 31)
    for level in range(octave(t.shared(n)), octave(n) + 1):
        part = (part_hash & _U((1 << level) - 1)).astype(np.int64)
        # A part of c shingles stands for c - 1 misses: count those that are not the first of their part.
        order = np.argsort(part, kind="stable")
        first = _runs(part[order])
        opens = np.zeros(len(part), dtype=bool)
        opens[order[first]] = True
        filled = np.cumsum(~opens)
        stop = int(np.searchsorted(filled, need)) + 1
        chosen = np.argsort(part[:stop], kind="stable")
        groups = np.split(chosen, _runs(part[:stop][chosen])[1:])
        for group in groups:
            if len(group) > 1:
                x = frequent[np.sort(group)]
                i, j = np.triu_indices(len(x), 1)
                lo, hi = np.minimum(x[i], x[j]), np.maximum(x[i], x[j])
                out.append(mix(lo * _U(3) + mix(hi, 41) + _U(level), 42))
    return np.concatenate(out)


PACKET = "bucket bigint, n bigint, hashes binary, docs binary, ids array<bigint>"


class _Sign:
    """Packets of (signature, node), gathered over slices."""

    def __init__(self, sketch: np.ndarray, buckets: int, shingle: int, t: Threshold):
        self.cells, self.frequent, self.buckets, self.shingle, self.t = sketch[:-1], int(sketch[-1]), buckets, shingle, t
        self.sigs: list[np.ndarray] = []
        self.nodes: list[np.ndarray] = []

    def __call__(self, kept, data, at):
        s = _Sets(data, at, self.shingle)
        key = s.key()
        lead = np.zeros(s.texts, dtype=bool)
        lead[np.unique(key, return_index=True)[1]] = True
        lead &= s.n >= self.t.least  # smaller sets link only when equal
        # A shingle's place in the common order: its weight, then 56 bits of its hash.
        weight = self.cells[(s.g >> _U(64 - SKETCH_BITS)).astype(np.int64)]
        g, text = (weight.astype(_U) << _U(56)) | (s.g >> _U(8)), s.text
        sort_within(g, s.at)
        weight = g >> _U(56)
        need = s.n - self.t.shared(s.n) + 1
        rare = np.bincount(text[weight <= _U(self.frequent)], minlength=s.texts)
        plain = lead & (rare >= need)
        rank = np.arange(len(g)) - s.at[text]
        take = plain[text] & (rank < need[text])
        sigs, owners = [mix(g[take], 21)], [text[take]]
        for k in np.flatnonzero(lead & ~plain).tolist():
            a, r, b = s.at[k], rare[k], s.at[k + 1]
            made = combination_signatures(g[a : a + r], g[a + r : b], int(s.n[k]), self.t)
            sigs.append(made)
            owners.append(np.full(len(made), k))
        self.sigs += sigs
        self.nodes.append(key[np.concatenate(owners)])
        if sum(map(len, self.nodes)) >= FLUSH_ENTRIES:
            yield from self.finish()

    def finish(self):
        if not self.nodes:
            return
        sig, node = np.concatenate(self.sigs), np.concatenate(self.nodes)
        self.sigs, self.nodes = [], []
        order = np.lexsort((node, sig))
        sig, node = sig[order], node[order]
        fresh = np.append(True, (sig[1:] != sig[:-1]) | (node[1:] != node[:-1])) if len(sig) else np.empty(0, dtype=bool)
        sig, node = sig[fresh], node[fresh]
        first = _runs(sig)
        size = np.diff(np.append(first, len(sig)))
        settled = np.repeat(size > 1, size)

        def packet(b, sig, node):
            used, local = np.unique(node, return_inverse=True)
            return [[b], [len(sig)], [_pack(_deltas(sig), _U)], [_pack(local, np.uint32)], [used]]

        if settled.any():
            yield packet(-1, sig[settled], node[settled])
        sig, node = sig[first], node[first]
        numbers, cuts = _bucket_cuts(sig, self.buckets)
        for b, i, j in zip(numbers.tolist(), cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            yield packet(b, sig[i:j], node[i:j])


SHARED = "sig bigint, node bigint, hub bigint"


def _shared_of_bucket():
    kinds = to_arrow_schema(schema_of(SHARED))

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        settled = key[0].as_py() < 0

        def rows(sig, node):
            order = np.lexsort((node, sig))
            sig, node = sig[order], node[order]
            fresh = np.append(True, (sig[1:] != sig[:-1]) | (node[1:] != node[:-1])) if len(sig) else np.empty(0, dtype=bool)
            sig, node = sig[fresh], node[fresh]
            first = _runs(sig)
            size = np.diff(np.append(first, len(sig)))
            hub = np.repeat(node[first], size)
            live = np.repeat(size > 1, size)
            return pa.RecordBatch.from_arrays([column_array(v, f.type) for v, f in zip((sig[live].view(np.int64), node[live], hub[live]), kinds, strict=True)], names=kinds.names)

        sigs, nodes = [], []
        for batch in batches:
            for r in batch.to_pylist():
                sigs.append(np.cumsum(_unpack(r["hashes"], r["n"], _U)))
                nodes.append(np.array(r["ids"], dtype=np.int64)[_unpack(r["docs"], r["n"], np.uint32)])
                if settled:
                    yield rows(sigs.pop(), nodes.pop())
        if sigs:
            yield rows(np.concatenate(sigs), np.concatenate(nodes))
        give_back()

    return run


def _near_in_bitmap(pairs: DataFrame, t: Threshold) -> DataFrame:
    """Pairs whose sizes and parity bitmaps allow a link: |A ^ B| <= (den - num) / (den + num) * (|A| + |B|)."""

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            na, nb = (batch.column(i).to_numpy().astype(np.int64) for i in (2, 3))
            both = _Bitmaps(batch.column(4).to_pylist() + batch.column(5).to_pylist())
            apart = both.apart(np.arange(len(na)), len(na) + np.arange(len(na)))
            ok = (t.den * np.minimum(na, nb) >= t.num * np.maximum(na, nb)) & t.may_link(apart, na + nb)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(ok)), batch.column(1).filter(pa.array(ok))], names=["a", "b"])

    return pairs.select("a", "b", "na", "nb", "ba", "bb").mapInArrow(keep, "a bigint, b bigint")


def _with_bitmaps(pairs: DataFrame, nodes: DataFrame) -> DataFrame:
    left = nodes.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("bitmap").alias("ba"))
    right = nodes.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("bitmap").alias("bb"))
    return pairs.join(left, "a").join(right, "b")


def _filter_words(keys: DataFrame) -> np.ndarray:
    """A one-hash membership filter of ``1 << FILTER_BITS`` bits, whatever the input."""
    spots = keys.select(F.pmod("row_key", F.lit(1 << FILTER_BITS)).alias("at"))
    words = spots.selectExpr("shiftright(at, 6) AS w", "shiftleft(1L, cast(at % 64 as int)) AS bit").groupBy("w").agg(F.bit_or("bit").alias("bits"))
    table = words.toArrow()
    out = np.zeros(1 << (FILTER_BITS - 6), dtype=np.int64)
    out[table.column("w").to_numpy()] = table.column("bits").to_numpy()
    return out.view(np.uint64)


def packed_set(g: np.ndarray) -> bytes:
    """A sorted set as byte planes of the steps between 48 bits of its hashes, after its size.

    48 bits miscount one of a hundred million pairs of sets of 1,700 shingles.
    """
    steps = np.diff(g >> _U(16), prepend=_U(0)).view(np.uint8).reshape(-1, 8)[:, :6]
    return len(g).to_bytes(4, "little") + pa.compress(np.ascontiguousarray(steps.T).tobytes(), codec="zstd", asbytes=True)


def unpacked_set(b: bytes) -> np.ndarray:
    n = int.from_bytes(b[:4], "little")
    steps = np.zeros((n, 8), dtype=np.uint8)
    steps[:, :6] = np.frombuffer(pa.decompress(b[4:], 6 * n, codec="zstd"), dtype=np.uint8).reshape(6, n).T
    return np.cumsum(steps.view(_U).reshape(n))


def _sets_of(docs: DataFrame, nodes: DataFrame, shingle: int) -> DataFrame:
    """(node, shingles) of ``nodes`` (node, row_key).  Only texts that may hold a needed set are split."""
    words = docs.sparkSession.sparkContext.broadcast(_filter_words(nodes))

    def make():
        table = words.value

        def kernel(kept, data, at):
            spot = kept[0].to_numpy() & ((1 << FILTER_BITS) - 1)
            hit = (table[spot >> 6] >> (spot & 63).astype(_U)) & _U(1) == 1
            if not hit.any():
                return
            s = _Sets(*chosen_texts(data, at, hit), shingle)
            key = s.key()
            lead = np.zeros(s.texts, dtype=bool)
            lead[np.unique(key, return_index=True)[1]] = True
            chosen = np.flatnonzero(lead & (s.n > 0))
            yield [key[chosen], kept[0].to_numpy()[hit][chosen], [packed_set(s.g[s.at[k] : s.at[k + 1]]) for k in chosen.tolist()]]

        return kernel

    sets = map_chunks(docs, "text", ["row_key"], "node bigint, row_key bigint, shingles binary", make)
    # Joins with needed nodes leave out what only the filter let through.
    return sets.dropDuplicates(["node"]).select("node", "shingles")


def sets_link(p: np.ndarray, q: np.ndarray, t: Threshold) -> bool:
    """The exact test of two sorted sets."""
    z = np.concatenate([p, q])
    z.sort(kind="stable")
    both = np.count_nonzero(z[1:] == z[:-1])
    return t.den * both >= t.num * (len(p) + len(q) - both)


def _verified(pairs: DataFrame, docs: DataFrame, nodes: DataFrame, shingle: int, t: Threshold) -> DataFrame:
    """The pairs (a, b) of nodes whose full sets link."""
    needed = cut(nodes.select("node", "row_key").join(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "node", "left_semi"))
    sets = _sets_of(docs, needed, shingle)

    def decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = pa.array([sets_link(unpacked_set(x.as_py()), unpacked_set(y.as_py()), t) for x, y in zip(batch.column(2), batch.column(3), strict=True)], type=pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(ok), batch.column(1).filter(ok)], names=["a", "b"])
        give_back()

    met = pairs.join(sets.select(F.col("node").alias("a"), F.col("shingles").alias("sa")), "a").join(sets.select(F.col("node").alias("b"), F.col("shingles").alias("sb")), "b")
    return met.select("a", "b", "sa", "sb").mapInArrow(decide, "a bigint, b bigint")


#: Bytes of sets that a task decides on at once.
TASK_SET_BYTES = 48_000_000


class _Entries:
    """The nodes of a bucket, and its (signature, node) entries sorted by signature and size."""

    def __init__(self, table: pa.Table):
        self.names, roots, self.n = (table.column(c).to_numpy() for c in ("node", "root", "n"))
        self.root = np.unique(roots, return_inverse=True)[1]
        self.bitmaps = _Bitmaps(table.column("bitmap").to_pylist())
        lists = table.column("sigs").combine_chunks()
        sig = lists.flatten().to_numpy()
        node = np.repeat(np.arange(len(self.names)), lists.value_lengths().to_numpy())
        order = np.lexsort((self.names[node], self.n[node], sig))
        self.sig, self.node = sig[order], node[order]

    def near_pairs(self, t: Threshold, *differ: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(node, node, symmetric difference at least) of pairs that share a signature, may link by size and bitmap, and differ in each array.

        The arrays are read anew at each step, so a caller may unite what it has settled.
        """
        live = np.arange(len(self.sig))
        for step in range(1, len(self.sig)):
            live = live[live + step < len(self.sig)]
            # Sorted by size within a signature: once too small for a partner, too small for all later ones.
            x, y = self.node[live], self.node[live + step]
            go = (self.sig[live + step] == self.sig[live]) & (t.den * self.n[x] >= t.num * self.n[y])
            live, x, y = live[go], x[go], y[go]
            if not len(live):
                return
            for kind in differ:
                apart = kind[x] != kind[y]
                x, y = x[apart], y[apart]
            apart = self.bitmaps.apart(x, y)
            ok = t.may_link(apart, self.n[x] + self.n[y])
            if ok.any():
                yield x[ok], y[ok], apart[ok]


class _Forest:
    """Disjoint groups of nodes, and the pairs that joined them: always fewer than the nodes."""

    def __init__(self, group: np.ndarray):
        self.first, self.group, self.above, self.pairs = group.copy(), group, list(range(int(group.max(initial=-1)) + 1)), []

    def top(self, k: int) -> int:
        r, above = int(self.first[k]), self.above
        while above[r] != r:
            above[r] = r = above[above[r]]
        return r

    def join(self, i: int, j: int, x: int, y: int) -> None:
        self.above[max(x, y)] = min(x, y)
        self.pairs.append((i, j))

    def settle(self) -> None:
        """Write the groups united so far into the array that ``near_pairs`` reads."""
        above = np.array(self.above)
        while (above[above] != above).any():
            above = above[above]
        self.group[:] = above[self.first]

    def named(self, names: np.ndarray) -> pa.RecordBatch:
        made = np.array(self.pairs, dtype=np.int64).reshape(-1, 2)
        return pa.RecordBatch.from_arrays([pa.array(names[made[:, 0]]), pa.array(names[made[:, 1]])], names=["a", "b"])


def candidate_forest(e: _Entries, t: Threshold) -> _Forest:
    """Pairs that hold together all nodes that may link, by bitmap, to one of another root."""
    forest = _Forest(np.arange(len(e.names)))
    for x, y, _ in e.near_pairs(t, e.root, forest.group):
        for i, j in zip(x.tolist(), y.tolist(), strict=True):
            p, q = forest.top(i), forest.top(j)
            if p != q:
                forest.join(i, j, p, q)
        forest.settle()
    return forest


def spanning_links(e: _Entries, packed: list[bytes], t: Threshold, *differ: np.ndarray) -> _Forest:
    """Links that join roots, decided on full sets: as few as unite all roots that link."""
    forest = _Forest(e.root)
    sets: dict[int, np.ndarray] = {}

    def held(k: int) -> np.ndarray:
        if k not in sets:
            sets[k] = unpacked_set(packed[k])
        return sets[k]

    for x, y, _ in e.near_pairs(t, e.root, *differ):
        before = len(forest.pairs)
        for i, j in zip(x.tolist(), y.tolist(), strict=True):
            p, q = forest.top(i), forest.top(j)
            if p != q and sets_link(held(i), held(j), t):
                forest.join(i, j, p, q)
        if len(forest.pairs) > before:
            forest.settle()
    return forest


ENTRY = "bucket bigint, node bigint, root bigint, n bigint, bitmap binary, sigs array<bigint>"


def _open_entries(shared: DataFrame, root: DataFrame, nodes: DataFrame, buckets: int, t: Threshold) -> DataFrame:
    """Per bucket of signatures, the nodes that may link by bitmap to one of another component there, with the closest (far, near)."""
    rooted = shared.select("sig", "node").join(root, "node", "left").select("sig", "node", F.coalesce("root", "node").alias("root"))
    mixed = rooted.groupBy("sig").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("sig")
    # A node goes to a bucket once, with all its signatures there.
    rows = rooted.join(mixed, "sig", "left_semi").withColumn("bucket", F.pmod(F.xxhash64("sig"), F.lit(buckets)))
    rows = rows.repartition("node").groupBy("node", "bucket").agg(F.first("root").alias("root"), F.collect_set("sig").alias("sigs"))
    rows = rows.join(nodes.select("node", "n", "bitmap"), "node").select("bucket", "node", "root", "n", "bitmap", "sigs")
    out = ENTRY + ", far bigint, near bigint"
    kinds = to_arrow_schema(schema_of(out))

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches))
        e = _Entries(table)
        none = np.iinfo(np.int64).max
        best = np.full(len(e.names), none)
        for x, y, apart in e.near_pairs(t, e.root):
            far = (apart * 1_000_000 // (e.n[x] + e.n[y])) << 32
            np.minimum.at(best, x, far | y)
            np.minimum.at(best, y, far | x)
        found = np.flatnonzero(best < none)
        table = table.take(pa.array(found))
        near = e.names[best[found] & 0xFFFFFFFF]
        made = pa.Table.from_arrays([*table.columns, pa.array(best[found] >> 32), pa.array(near)], names=kinds.names)
        yield from made.cast(kinds).to_batches(max_chunksize=10_000)
        give_back()

    return rows.groupBy("bucket").applyInArrow(run, out)


def _candidate_groups(entries: DataFrame, root: DataFrame, t: Threshold) -> DataFrame:
    """(node, group): nodes that may still link to one of another component, and those that hold together through such pairs."""
    rows = entries.drop("root", "far", "near").join(root, "node", "left").withColumn("root", F.coalesce("root", "node"))

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = _Entries(pa.Table.from_batches(list(batches)))
        yield candidate_forest(e, t).named(e.names)
        give_back()

    return components(rows.groupBy("bucket").applyInArrow(run, "a bigint, b bigint")).toDF("node", "group")


def _links_of_groups(groups: DataFrame, root: DataFrame, nodes: DataFrame, sets: DataFrame, t: Threshold, task_bytes: int) -> DataFrame:
    """Links (a, b) between components, decided on full sets: a task gives fewer than it has nodes.

    A node's set travels once, unless its bucket of groups has more than ``task_bytes``: it is cut
    into parts by node then, and every two parts meet in a task.
    """
    rows = groups.join(root, "node", "left").join(nodes.select("node", "n", "bitmap"), "node")
    total = rows.agg(F.sum(6 * F.col("n") + 300)).first()[0] or 0
    buckets = max(1, -(-4 * total // task_bytes))
    rows = rows.select(F.pmod(F.xxhash64("group"), F.lit(buckets)).alias("bucket"), "node", F.coalesce("root", "node").alias("root"), "n", "bitmap", F.array("group").alias("sigs"))
    size = rows.groupBy("bucket").agg(F.ceil(2 * F.sum(6 * F.col("n") + 300) / task_bytes).cast("int").alias("parts"))
    dealt = rows.join(size, "bucket").withColumn("parts", F.when(F.col("parts") <= 2, 1).otherwise(F.col("parts")))
    dealt = dealt.withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))
    dealt = dealt.join(sets, "node").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    dealt = dealt.withColumns({"lo": F.least("part", "other"), "hi": F.greatest("part", "other")}).drop("other", "parts")

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches))
        e = _Entries(table)
        differ = [table.column("part").to_numpy()] if key[1].as_py() != key[2].as_py() else []
        yield spanning_links(e, table.column("shingles").to_pylist(), t, *differ).named(e.names)
        give_back()

    return dealt.groupBy("bucket", "lo", "hi").applyInArrow(run, "a bigint, b bigint")


def _named(least: DataFrame, root: DataFrame) -> DataFrame:
    """(node, component_id): the least doc_id of a node's component.

    Components of more than ``HOT_NODES`` nodes, of which there are few, are met by a broadcast and not in one task.
    """
    linked = least.join(root, "node")
    names = cut(linked.groupBy("root").agg(F.min("d").alias("component_id"), F.count("*").alias("nodes")))
    hot = names.where(F.col("nodes") > HOT_NODES).select("root", "component_id")
    rest = names.where(F.col("nodes") <= HOT_NODES).select("root", "component_id")
    marked = linked.join(F.broadcast(hot.toDF("hot", "hot_id")), F.col("root") == F.col("hot"), "left")
    found = marked.where("hot IS NOT NULL").select("node", F.col("hot_id").alias("component_id"))
    found = found.unionByName(marked.where("hot IS NULL").join(rest, "root").select("node", "component_id"))
    return least.join(found, "node", "left").select("node", F.when(F.col("component_id").isNull(), F.col("d")).otherwise(F.col("component_id")).alias("component_id"))


def link_documents(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", shingle: int = SHINGLE, threshold: Threshold = Threshold(), bucket_entries: int = BUCKET_ENTRIES, task_set_bytes: int = TASK_SET_BYTES) -> DataFrame:
    """One row for each document row: doc_id, n_shingles, component_id (least doc_id reachable by links)."""
    spark, t = docs.sparkSession, threshold
    ship(spark)
    docs = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.xxhash64(F.col(doc_id).cast("string")).alias("row_key"), F.col(text).alias("text"))
    base = cut_table(map_chunks(docs, "text", ["doc_id", "row_key"], BASE, lambda: _Base(shingle)), "sets")
    sketch = spark.sparkContext.broadcast(_sketch(base))
    base = base.where("block IS NULL").select("doc_id", "row_key", "n", "node", "bitmap")
    full = base.where("n > 0")
    total = full.agg(F.sum("n")).first()[0] or 0
    buckets = max(8, -(-total // (6 * bucket_entries)))
    packets = map_chunks(docs, "text", [], PACKET, lambda: _Sign(sketch.value, buckets, shingle, t))
    keyed = packets.withColumn("bucket", F.when(F.col("bucket") < 0, -1 - F.pmod(F.xxhash64("docs"), F.lit(buckets))).otherwise(F.col("bucket")))
    shared = cut_table(keyed.groupBy("bucket").applyInArrow(_shared_of_bucket(), SHARED), "shared")
    release(spark)
    # Only nodes with a signature in common with another can link.
    nodes = cut(full.groupBy("node").agg(F.min("row_key").alias("row_key"), F.first("n").alias("n"), F.first("bitmap").alias("bitmap")).join(shared.select("node").distinct(), "node", "left_semi"))

    hubs = shared.where("node <> hub").groupBy(F.col("node").alias("a"), F.col("hub").alias("b")).agg(F.count("*").alias("common"))
    best = hubs.groupBy("a").agg(F.max(F.struct("common", (-F.col("b")).alias("b"))).alias("m")).select("a", (-F.col("m.b")).alias("b"))
    tried = cut(_near_in_bitmap(_with_bitmaps(best, nodes), t).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    root = components(_verified(tried, docs, nodes, shingle, t))
    release(spark)
    entries = cut(_open_entries(shared, root, nodes, max(4, buckets // 4), t))
    release(spark)
    closest = entries.groupBy("node").agg(F.min(F.struct("far", "near"))["near"].alias("near"))
    pairs = cut(closest.select(F.least("node", "near").alias("a"), F.greatest("node", "near").alias("b")).distinct())
    if pairs.limit(1).count():
        root = components(root.where("node <> root").toDF("a", "b").union(_verified(pairs, docs, nodes, shingle, t)))
        release(spark)
        groups = _candidate_groups(entries, root, t)
        if groups.limit(1).count():
            needed = cut(nodes.select("node", "row_key").join(groups.select("node"), "node", "left_semi"))
            found = _links_of_groups(groups, root, nodes, _sets_of(docs, needed, shingle), t, task_set_bytes)
            root = components(root.where("node <> root").toDF("a", "b").union(found))
        release(spark)

    named = _named(full.groupBy("node").agg(F.min("doc_id").alias("d")), root)
    return base.join(named, "node", "left").select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))
