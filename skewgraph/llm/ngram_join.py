"""Exact Jaccard self-join of word-shingle sets by partitions of the universe.

Sets of like size meet in bands of size.  In a band, a hash divides the universe of
shingles into segments.  Two sets of the band that are similar enough differ in at most H
shingles, so if a set picks segments with tolerances (0: equal, 1: one shingle more or
less) whose sum of (tolerance + 1) exceeds H, each partner agrees with it in one of them
(pigeonhole).  Equal segments are found by a hash of the segment's subset; in bands of
small sets also subsets with one shingle deleted are indexed, for tolerance 1.

The allocation of tolerances is by cost: one pass counts how many sets hold each subset.
A segment whose subset no other set holds costs nothing; a set with more than H units of
no cost has no partner and produces no candidate at all.  Others pick the rarest.  Sets
are known by a 128-bit digest, so exact copies are one set.  Candidates are verified
exactly on the shingle hashes.  For components, a candidate pair of one component already
needs no check: pairs of a star around each subset's first set go first, then what remains
between different components.

A set with too few non-empty segments for its H is also indexed shingle by shingle; a pair
of two such sets meets there, and a pair with one other set is found from the other.

Shingles are 64-bit hashes of their words (two of a trillion differ wrongly with chance
10^-7); texts are whole.  Null and empty texts and those without a word have the empty
set, which links with nothing.  Repeated rows are separate documents with equal sets.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

WORDS_IN_SHINGLE = 5
NUMERATOR, DENOMINATOR = 75, 100
STRIDE = (4 / 3) ** 2  # between the lower ends of bands; bands overlap by 4 / 3
SMALL = 24  # largest sets of bands with one-deletion neighbourhoods
SLICE_BYTES = 3 << 19
U = np.uint64
ODD = [U(0x9E3779B97F4A7C15), U(0xC2B2AE3D27D4EB4F), U(0x165667B19E3779F9), U(0x27D4EB2F165667C5), U(0x85EBCA77C2B2AE63)]
EQUAL, DELETED = 0, 1
TOKENWISE = 0  # band number of the index shingle by shingle


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> U(30))) * U(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> U(27))) * U(0x94D049BB133111EB)
    return h ^ (h >> U(31))


def _inverse_powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = np.full(n, U(base)), np.full(n, U(pow(base, -1, 1 << 64)))
    up[0] = down[0] = 1
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


SYMBOLS = mix(np.arange(1, 257, dtype=U))
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32


def word_hashes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of all texts in order, and each text's number of words."""
    flat = pc.fill_null(texts, "").cast(pa.large_binary())
    offsets = np.frombuffer(flat.buffers()[1], np.int64)[flat.offset : flat.offset + len(flat) + 1]
    data = np.frombuffer(flat.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]
    offsets = offsets - offsets[0]
    if not len(data):
        return np.zeros(0, U), np.zeros(len(texts), np.int64)
    inside = ~SPACE[data]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    cuts = offsets[:-1][offsets[:-1] < len(data)]
    first[cuts] = inside[cuts]  # a text begins a word of its own
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    ends = offsets[1:][offsets[1:] > 0] - 1
    last[ends] = inside[ends]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    up, down = _inverse_powers(0x9E3779B97F4A7C15 | 1, len(data) + 1)
    sums = np.concatenate([np.zeros(1, U), np.cumsum(SYMBOLS[LOWER[data]] * up[: len(data)], dtype=U)])
    words = mix((sums[end] - sums[start]) * down[start] + (end - start).astype(U))
    many = np.diff(np.searchsorted(start, offsets))
    return words, many


def shingle_sets(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each text, one behind the other, and their numbers."""
    words, many = word_hashes(texts)
    k = WORDS_IN_SHINGLE
    some = np.where(many >= k, many - k + 1, (many > 0).astype(np.int64))
    begin = np.cumsum(many) - many
    doc = np.repeat(np.arange(len(many)), some)
    at = np.repeat(begin - (np.cumsum(some) - some), some) + np.arange(some.sum())
    length = np.minimum(many[doc], k)
    h = length.astype(U)
    for j in range(k):
        there = length > j
        w = words[np.minimum(at + j, max(0, len(words) - 1))] if len(words) else np.zeros(0, U)
        h = h + np.where(there, mix(w + ODD[j]) * ODD[(j + 1) % 5], U(0))
        h = (h << U(7)) | (h >> U(57))
    h = mix(h)
    ends = np.cumsum(some).tolist()
    for lo, hi in zip([0, *ends[:-1]], ends, strict=True):
        h[lo:hi].sort()
    keep = np.ones(len(h), bool)
    keep[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    return h[keep], np.bincount(doc[keep], minlength=len(many))


def digests(h: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits of each set, in two halves; sets in order of ``sizes``."""
    ends = np.concatenate([[0], np.cumsum(sizes)])
    halves = []
    for salt in (U(0x243F6A8885A308D3), U(0x13198A2E03707344)):
        sums = np.concatenate([np.zeros(1, U), np.cumsum(mix(h + salt), dtype=U)])
        halves.append(mix(sums[ends[1:]] - sums[ends[:-1]] + sizes.astype(U)))
    return halves[0], halves[1]


# --- bands -------------------------------------------------------------------------


def differ(a: int | np.ndarray, b: int | np.ndarray):
    """Most shingles in which linked sets of sizes a and b differ: |a| + |b| - 2 * least overlap."""
    # least overlap o with o >= t (a + b - o)
    least = -(-(NUMERATOR * (a + b)) // (NUMERATOR + DENOMINATOR))
    return a + b - 2 * least


def band_ends(k: int) -> tuple[int, int]:
    """Sizes of band k = 1, 2, ...: linked sets have a band in common."""
    low = math.ceil(STRIDE ** (k - 1) - 1e-9)
    return low, math.floor(STRIDE**k * DENOMINATOR / NUMERATOR + 1)


def is_small(k: int) -> bool:
    return k != TOKENWISE and band_ends(k)[1] <= SMALL


def bands_of(n: int) -> list[int]:
    k = int(math.log(max(n, 1)) / math.log(STRIDE)) + 1
    return [b for b in range(max(1, k - 2), k + 2) if band_ends(b)[0] <= n <= band_ends(b)[1]]


def segments(k: int) -> int:
    """Number of segments of band k.

    Enough non-empty ones for the sets at both ends: each needs more than its own H.  In
    bands of small sets a segment gives two units, so half as many do."""
    low, high = band_ends(k)
    most = int(max(differ(high, int(b)) for b in range(max(low, math.ceil(high * NUMERATOR / DENOMINATOR)), high + 1)))
    if high <= SMALL:
        return max(1, math.ceil((most + 1) / 2))
    slack = 1.2 + 4 / math.sqrt(most + 1)
    return math.ceil((most + 1) * slack)


def most_differ(total):
    """At least as much as linked sets of ``total`` shingles together can differ in; monotone."""
    return total * (DENOMINATOR - NUMERATOR) // (DENOMINATOR + NUMERATOR)


def need(n: np.ndarray, k: int, oriented: bool = False) -> np.ndarray:
    """Units that a set of size n must pick in band k: more than it can differ from any
    partner there; oriented: from any partner that is not larger."""
    top = n if oriented else n * DENOMINATOR // NUMERATOR
    if not oriented and k != TOKENWISE:
        top = np.minimum(top, band_ends(k)[1])
    return most_differ(n + top) + 1


def subset_keys(h: np.ndarray, doc: np.ndarray, k: int) -> tuple[np.ndarray, ...]:
    """(doc, key, kind, segment) of all subsets of the sets ``h`` (grouped by ``doc``) in band k."""
    small = is_small(k)
    mixed = mix(h ^ U((k * 0x9E3779B97F4A7C15) & (2**64 - 1)))
    if k == TOKENWISE:
        return doc, mixed, np.zeros(len(h), np.uint8), np.zeros(len(h), np.int64)
    m = segments(k)
    seg = ((mixed >> U(32)) * U(m) >> U(32)).astype(np.int64)
    # one plain sort of place and position together
    low = U(max(1, len(h).bit_length()))
    both = ((doc * m + seg).astype(U) << low) | np.arange(len(h), dtype=U)
    both.sort()
    place = (both >> low).astype(np.int64)
    parts = mix(mixed[(both & ((U(1) << low) - U(1))).astype(np.int64)])
    first = np.flatnonzero(np.concatenate([[True], place[1:] != place[:-1]])) if len(place) else np.zeros(0, np.int64)
    total = np.add.reduceat(parts, first) if len(first) else np.zeros(0, U)
    tag = mix((place[first] % m).astype(U) + U(k << 40))
    keys, docs, segs = mix(total ^ tag), place[first] // m, place[first] % m
    if not small:  # a subset is its segment's only one, so segments need no numbers
        return docs, keys, np.zeros(len(keys), np.uint8), np.zeros(len(keys), np.int64)
    of = np.repeat(np.arange(len(first)), np.diff(np.concatenate([first, [len(place)]])))
    without = total[of] - parts  # the subset with one shingle deleted
    return (
        np.concatenate([docs, docs[of]]), np.concatenate([keys, mix(without ^ tag[of])]),
        np.concatenate([np.zeros(len(keys), np.uint8), np.ones(len(of), np.uint8)]), np.concatenate([segs, segs[of]]),
    )


def bucket_bits(parts: int) -> int:
    """Bits of a hash that name a bucket: a task's share of keys shrinks with more partitions."""
    return min(16, max(10, (parts - 1).bit_length()))


SMALL_BANDS = [k for k in range(1, 20) if is_small(k)]

# --- first pass: sets and their subsets ----------------------------------------------

META = "doc_id long, digest long, n_shingles long, lo long, hi long, units binary, scarce boolean"
INDEX = "bucket int, low binary, mid binary, sets binary, tags binary"
MEMBERS = "bucket int, keys binary, sets binary, tags binary, roots binary"
UNITS = "bucket int, lo binary, band binary, size binary, filled binary"


def _meta(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of each document its set's size and digest, and (band, filled units) pairs."""
    common.vacate()
    for whole in batches:
        for batch in common.byte_slices(whole, "text", SLICE_BYTES):
            h, sizes = shingle_sets(common.column(batch, "text"))
            lo, hi = digests(h, sizes)
            _, units = subsets(h, sizes, np.arange(len(sizes)).astype(U))
            packed, scarce = [b""] * len(sizes), np.zeros(len(sizes), bool)
            if units:
                turn = np.argsort(units[0], kind="stable")
                of, pairs = units[0][turn].astype(np.int64), np.stack([units[1][turn].astype("<u4"), units[3][turn]], 1).astype("<u4")
                cuts = np.flatnonzero(np.concatenate([[True], of[1:] != of[:-1], [True]]))
                scarce[of[(pairs[:, 0] != TOKENWISE) & (pairs[:, 1] < most_differ(2 * sizes[of]) + 1)]] = True
                for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                    packed[of[a]] = pairs[a:b].tobytes()
            yield pa.RecordBatch.from_arrays(
                [common.column(batch, "doc_id"), common.column(batch, "digest"), pa.array(sizes, pa.int64()), pa.array(lo.view(np.int64)), pa.array(hi.view(np.int64)), pa.array(packed, pa.binary()), pa.array(scarce)],
                names=["doc_id", "digest", "n_shingles", "lo", "hi", "units", "scarce"],
            )


def _units(batches: Iterator[pa.RecordBatch], bits: int) -> Iterator[pa.RecordBatch]:
    """Unit rows of the sets in meta rows, packed by bucket of the set."""
    for batch in batches:
        units = common.column(batch, "units").to_pylist()
        many = [len(u or b"") // 8 for u in units]
        pairs = np.frombuffer(b"".join(u for u in units if u), "<u4").reshape(-1, 2)
        lo = np.repeat(common.column(batch, "lo").to_numpy().view(U), many)
        sizes = np.repeat(common.column(batch, "n_shingles").to_numpy().astype(np.uint32), many)
        out = _pack((lo >> U(64 - bits)).astype(np.int64), [lo, pairs[:, 0].astype(np.uint8), sizes, pairs[:, 1].astype(np.uint32)], ["lo", "band", "size", "filled"])
        if out is not None:
            yield out


def _pack(bucket: np.ndarray, columns: list[np.ndarray], names: list[str]) -> pa.RecordBatch | None:
    """One row a bucket with the packed columns of its rows."""
    if not len(bucket):
        return None
    turn = np.argsort(bucket, kind="stable")
    bucket = bucket[turn]
    cuts = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1], [True]]))
    arrays = [pa.array(bucket[cuts[:-1]].astype(np.int32))]
    for c in columns:
        c = np.ascontiguousarray(c[turn])
        arrays.append(pa.Array.from_buffers(pa.large_binary(), len(cuts) - 1, [None, pa.py_buffer((cuts * c.itemsize).astype(np.int64)), pa.py_buffer(c.tobytes())]).cast(pa.binary()))
    return pa.RecordBatch.from_arrays(arrays, names=["bucket", *names])


def memberships(sizes: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """(band, documents in it) for sets of ``sizes``."""
    if not sizes.max(initial=0):
        return
    top = int(math.log(sizes.max()) / math.log(STRIDE)) + 3
    for k in range(1, top + 1):
        low, high = band_ends(k)
        inside = np.flatnonzero((sizes >= low) & (sizes <= high))
        if len(inside):
            yield k, inside


def subsets(h: np.ndarray, sizes: np.ndarray, lo: np.ndarray) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Index rows (key, set, tag) and unit rows (set, band, size, filled units) of distinct sets.

    tag: band in the low 7 bits, kind in bit 7, above it the segment in bands of small sets and
    the set's size elsewhere."""
    doc = np.repeat(np.arange(len(sizes)), sizes)
    index: list[tuple] = []
    units: list[tuple] = []

    def add(k, docs, own_h, own_doc):
        d, key, kind, seg = subset_keys(own_h, own_doc, k)
        if not is_small(k):
            seg = np.minimum(sizes[d], 0xFFFFFF)
        index.append((key, lo[d], (np.uint32(k) | (kind.astype(np.uint32) << np.uint32(7)) | ((seg & 0xFFFFFF).astype(np.uint32) << np.uint32(8)))))
        per = 2 if is_small(k) else 1
        filled = per * np.bincount(d[kind == EQUAL], minlength=len(sizes))[docs]
        units.append((lo[docs], np.full(len(docs), k, np.uint8), sizes[docs].astype(np.uint32), filled.astype(np.uint32)))
        return filled

    scarce = np.zeros(len(sizes), bool)
    for k, docs in memberships(sizes):
        member = np.zeros(len(sizes), bool)
        member[docs] = True
        take = member[doc]
        filled = add(k, docs, h[take], doc[take])
        scarce[docs[filled < need(sizes[docs], k)]] = True
    if scarce.any():
        take = scarce[doc]
        add(TOKENWISE, np.flatnonzero(scarce), h[take], doc[take])
    return [np.concatenate(c) for c in zip(*index, strict=True)] if index else [], [np.concatenate(c) for c in zip(*units, strict=True)] if units else []


def _index(batches: Iterator[pa.RecordBatch], bits: int) -> Iterator[pa.RecordBatch]:
    """Index rows packed by bucket; a key is its bucket and 48 more bits."""
    common.vacate()
    for whole in batches:
        for batch in common.byte_slices(whole, "text", SLICE_BYTES):
            h, sizes = shingle_sets(common.column(batch, "text"))
            lo, _ = digests(h, sizes)
            _, once = np.unique(lo, return_index=True)  # copies within a slice are one
            keep = np.zeros(len(sizes), bool)
            keep[once] = True
            keep &= sizes > 0
            h = h[keep[np.repeat(np.arange(len(sizes)), sizes)]]
            index, _ = subsets(h, sizes[keep], lo[keep])
            if index:
                key, of, tag = index
                out = _pack((key >> U(64 - bits)).astype(np.int64), [key.astype(np.uint32), (key >> U(32)).astype(np.uint16), of, tag], ["low", "mid", "sets", "tags"])
                if out is not None:
                    yield out


def _gather(batches: Iterator[pa.RecordBatch], kinds: dict[str, type]) -> dict[str, np.ndarray]:
    parts: dict[str, list[bytes]] = {n: [] for n in kinds}
    for batch in batches:
        for n in kinds:
            parts[n] += [x for x in common.column(batch, n).to_pylist() if x]
    return {n: np.frombuffer(b"".join(parts[n]), kinds[n]) for n in kinds}


SHARED = "bucket int, keys binary, sets binary, tags binary, equal binary, deleted binary"


def _shared(batches: Iterator[pa.RecordBatch], bits: int) -> Iterator[pa.RecordBatch]:
    """Subsets that different sets hold, with how many hold them whole and with one deleted."""
    batches = list(batches)
    got = _gather(batches, {"low": np.uint32, "mid": np.uint16, "sets": U, "tags": np.uint32})
    if not len(got["low"]):
        return
    buckets = [np.repeat(common.column(b, "bucket").to_numpy().astype(U), [len(x) // 4 for x in common.column(b, "low").to_pylist()]) for b in batches]
    key = (np.concatenate(buckets) << U(64 - bits)) | (got["mid"].astype(U) << U(32)) | got["low"].astype(U)
    turn = np.argsort(key)
    key = key[turn]
    again = np.zeros(len(key), bool)  # most keys stand alone and go no further
    again[1:] = key[1:] == key[:-1]
    again[:-1] |= again[1:]
    turn, key = turn[again], key[again]
    of, tag = got["sets"][turn], got["tags"][turn]
    if not len(key):
        return
    kind = (tag >> np.uint32(7)) & np.uint32(1)
    turn = np.lexsort((kind, of, key))
    key, of, tag, kind = key[turn], of[turn], tag[turn], kind[turn]
    fresh = np.ones(len(key), bool)  # one row for a key, set and kind
    fresh[1:] = (key[1:] != key[:-1]) | (of[1:] != of[:-1]) | (kind[1:] != kind[:-1])
    key, of, tag, kind = key[fresh], of[fresh], tag[fresh], kind[fresh]
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    group = np.cumsum(np.concatenate([[True], key[1:] != key[:-1]])) - 1
    equal = np.add.reduceat((kind == EQUAL).astype(np.int64), first).astype(np.uint32)
    deleted = np.add.reduceat((kind == DELETED).astype(np.int64), first).astype(np.uint32)
    # whole subsets meet whole or deleted ones; deleted ones meet only whole ones
    hot = ((equal > 1) | ((equal > 0) & (deleted > 0)))[group]
    key, of, tag, group = key[hot], of[hot], tag[hot], group[hot]
    out = _pack((of >> U(64 - bits)).astype(np.int64), [key, of, tag, equal[group], deleted[group]], ["keys", "sets", "tags", "equal", "deleted"])
    if out is not None:
        yield out


CHOSEN = "bucket int, keys binary, sets binary, kinds binary, sizes binary, least binary"


def choose(n: int, k: int, filled: int, rows: np.ndarray, oriented: bool) -> list[tuple[int, int, int]]:
    """Cost-based allocation of one set in one band: (key, kind wanted of partners, least size
    of partners that need it) to expand.

    ``rows``: its shared subsets (key, kind, segment, equal, deleted).  With u units of no
    cost, the unit at place j of the others serves partners that can differ in u + j or more."""
    lacking = int(need(np.array([n]), k, oriented)[0])
    small = is_small(k)
    by_segment: dict[int, list] = {}
    for key, kind, seg, equal, deleted in rows.tolist():
        by_segment.setdefault(seg if small else key, []).append((key, kind, equal, deleted))
    costs = []
    for own in by_segment.values():
        zero = [(key, EQUAL) for key, kind, equal, _ in own if kind == EQUAL and equal > 1]
        costs.append((sum(e - 1 for _, kind, e, _ in own if kind == EQUAL), zero))
        if small:
            one = [(key, DELETED) for key, kind, _, deleted in own if kind == EQUAL and deleted] + [(key, EQUAL) for key, kind, equal, _ in own if kind == DELETED and equal]
            extra = sum(d if kind == EQUAL else e for _, kind, e, d in own)
            costs.append((max(extra, costs[-1][0]), one))  # never before its tolerance 0
    free = filled - len(costs)  # units of no cost: nobody else holds those subsets
    if lacking <= free:
        return []
    order = sorted(range(len(costs)), key=lambda i: (costs[i][0], i))
    least = lambda j: max(0, -(-(free + j) * (DENOMINATOR + NUMERATOR) // (DENOMINATOR - NUMERATOR)) - n)
    return [(*x, least(j)) for j, i in enumerate(order[: lacking - free]) for x in costs[i][1]]


def _chosen(batches: Iterator[pa.RecordBatch], oriented: bool, bits: int) -> Iterator[pa.RecordBatch]:
    """Of the subsets of each set, those that its allocation expands."""
    shared, unit = _split(batches)
    s = _gather(shared, {"a": U, "b": U, "c": np.uint32, "d": np.uint32, "e": np.uint32})
    u = _gather(unit, {"a": U, "b": np.uint8, "c": np.uint32, "d": np.uint32})
    if not len(s["a"]) or not len(u["a"]):
        return
    facts = np.unique(np.rec.fromarrays([u["a"], u["b"], u["c"], u["d"]], names="of,band,shingles,filled"))
    key, of, tag = s["a"], s["b"], s["c"]
    band, kind, seg = tag & np.uint32(127), (tag >> np.uint32(7)) & np.uint32(1), tag >> np.uint32(8)
    turn = np.lexsort((key, band, of))
    rows = np.stack([key[turn], kind[turn].astype(U), seg[turn].astype(U), s["d"][turn].astype(U), s["e"][turn].astype(U)], 1)
    of, band = of[turn], band[turn]
    cuts = np.flatnonzero(np.concatenate([[True], (of[1:] != of[:-1]) | (band[1:] != band[:-1]), [True]]))
    where = {(int(f["of"]), int(f["band"])): (int(f["shingles"]), int(f["filled"])) for f in facts[np.isin(facts["of"], of)]}
    out: list[list[int]] = [[], [], [], [], []]
    for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        own, k = int(of[a]), int(band[a])
        size, filled = where[own, k]
        for x, wanted, least in choose(size, k, filled, rows[a:b], oriented):
            for to, value in zip(out, (x, own, wanted, size, least), strict=True):
                to.append(value)
    keys = np.array(out[0], U)
    packed = _pack((keys >> U(64 - bits)).astype(np.int64), [keys, np.array(out[1], U), np.array(out[2], np.uint8), np.array(out[3], np.uint32), np.array(out[4], np.uint32)], ["keys", "sets", "kinds", "sizes", "least"])
    if packed is not None:
        yield packed


# --- candidates and verification -------------------------------------------------------

PAIRS = "a long, b long"
CELLS = "bucket int, a binary, b binary"
FACING = "bucket int, lo long, a binary, b binary"


def _annotate(batches: Iterator[pa.RecordBatch], bits: int) -> Iterator[pa.RecordBatch]:
    """Members of subsets with the component of each set, packed by bucket of the key."""
    split = _split(batches)
    s = _gather(split[0], {"a": U, "b": U, "c": np.uint32})
    r = _gather(split[1], {"a": U, "b": U})
    turn = np.argsort(r["a"])
    roots = _look(r["a"][turn], r["b"][turn], s["b"])
    out = _pack((s["a"] >> U(64 - bits)).astype(np.int64), [s["a"], s["b"], s["c"], roots], ["keys", "sets", "tags", "roots"])
    if out is not None:
        yield out


def _look(keys: np.ndarray, values: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Values of ``wanted``, themselves where there is none."""
    if not len(keys):
        return wanted
    i = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return np.where(keys[i] == wanted, values[i], wanted)


def _split(batches: Iterator[pa.RecordBatch]) -> tuple[list, list]:
    out: tuple[list, list] = ([], [])
    for batch in batches:
        what = common.column(batch, "what")
        for kind in (0, 1):
            rows = batch.filter(pc.equal(what, kind))
            if rows.num_rows:
                out[kind].append(rows)
    return out


def _candidates(how: str, oriented: bool, side: int):
    """Pairs of sets of different components that a chosen subset brings together, where the
    sizes allow a link.

    how: 'next' pairs each prober with the holder before it in order of size, 'other' with
    one holder of another component, 'all' with all of other components.  Pairs are packed by
    cells of a square of ``side`` by ``side``, so that a set travels to its cells and not to its pairs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        members, probes = _split(batches)
        m = _gather(members, {"a": U, "b": U, "c": np.uint32, "d": U})
        p = _gather(probes, {"a": U, "b": U, "c": np.uint8, "d": np.uint32, "e": np.uint32})
        if not len(p["a"]):
            return
        kind = ((m["c"] >> np.uint32(7)) & np.uint32(1)).astype(U)
        size = (m["c"] >> np.uint32(8)).astype(np.int64)
        sized = ~np.isin(m["c"] & np.uint32(127), SMALL_BANDS)  # small sets carry no size
        joint = mix(m["a"] + kind)
        turn = np.lexsort((m["b"], size, joint) if how == "next" else (m["b"], m["d"], joint))
        joint, holder, root, size, sized = joint[turn], m["b"][turn], m["d"][turn], size[turn], sized[turn]
        by_set = np.argsort(m["b"])
        own_root = _look(m["b"][by_set], m["d"][by_set], p["b"])
        wanted = mix(p["a"] + p["c"].astype(U))
        begin, end = np.searchsorted(joint, wanted), np.searchsorted(joint, wanted, side="right")
        some = begin < end
        if how != "next":
            # holders are in order of component: if first and last are of one's own, all are
            some[some] = (root[begin[some]] != own_root[some]) | (root[end[some] - 1] != own_root[some])
        begin, end, own_root, who = begin[some], end[some], own_root[some], p["b"][some]
        mine, least = p["d"][some].astype(np.int64), p["e"][some].astype(np.int64)

        def fitting(i: np.ndarray, at: np.ndarray) -> np.ndarray:
            """Whether holder ``at`` may be linked with prober ``i``."""
            s, n = size[at], mine[i]
            top = s <= n if oriented else s * NUMERATOR <= n * DENOMINATOR
            fits = (s >= least[i]) & (s * DENOMINATOR >= n * NUMERATOR) & top
            return (root[at] != own_root[i]) & (holder[at] != who[i]) & (fits | ~sized[at])

        every = np.arange(len(who))
        if how == "next":
            # place of each prober among the holders of its subset: behind all not larger than it
            n_most = np.int64(1 << 24)
            group = np.cumsum(np.concatenate([[False], joint[1:] != joint[:-1]])) if len(joint) else joint.astype(np.int64)
            ranks = group * n_most + size
            behind = np.searchsorted(ranks, group[begin] * n_most + np.minimum(mine, n_most - 1), side="right") if len(begin) else begin
            at = np.maximum(begin, behind - 1)
            at = np.where(holder[at] == who, np.maximum(begin, at - 1), at) if len(at) else at
        elif how == "other":
            at = np.where(fitting(every, begin), begin, end - 1)
        else:
            to, many = 0, np.cumsum(end - begin)
            while to < len(who):
                start, to = to, max(to + 1, int(np.searchsorted(many, (many[to - 1] if to else 0) + 500_000)))
                n = (end - begin)[start:to]
                at = np.repeat(begin[start:to] - (np.cumsum(n) - n), n) + np.arange(n.sum())
                i = np.repeat(every[start:to], n)
                keep = fitting(i, at)
                yield from _pair_rows(who[i[keep]], holder[at[keep]], side)
            return
        keep = fitting(every, at)
        yield from _pair_rows(who[keep], holder[at[keep]], side)

    return run


def _distinct(*columns: np.ndarray) -> list[np.ndarray]:
    """Distinct rows, the first column slowest."""
    turn = np.lexsort(columns[::-1])
    columns = [c[turn] for c in columns]
    fresh = np.ones(len(turn), bool)
    fresh[1:] = np.any([c[1:] != c[:-1] for c in columns], axis=0)
    return [c[fresh] for c in columns]


def _pair_rows(left: np.ndarray, right: np.ndarray, side: int) -> Iterator[pa.RecordBatch]:
    a, b = np.minimum(left, right), np.maximum(left, right)
    a, b = _distinct(a[a != b], b[a != b])
    out = _pack((a % U(side) * U(side) + b % U(side)).astype(np.int64), [a, b], ["a", "b"])
    if out is not None:
        yield out


def _cell_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Distinct pairs of each cell, one row a cell."""
    batches = list(batches)
    got = _gather(batches, {"a": U, "b": U})
    if len(got["a"]):
        cell = np.concatenate([np.repeat(common.column(x, "bucket").to_numpy().astype(np.int64), [len(v) // 8 for v in common.column(x, "a").to_pylist()]) for x in batches])
        cell, a, b = _distinct(cell, got["a"], got["b"])
        yield _pack(cell, [a, b], ["a", "b"])


def _cell_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The sets that each cell needs."""
    for batch in batches:
        los, cells = [], []
        for cell, a, b in zip(*(common.column(batch, c).to_pylist() for c in ("bucket", "a", "b")), strict=True):
            los.append(np.unique(np.frombuffer(a + b, np.int64)))
            cells.append(np.full(len(los[-1]), cell, np.int32))
        if los:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(los)), pa.array(np.concatenate(cells))], names=["lo", "bucket"])


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for whole in batches:
        for batch in common.byte_slices(whole, "text", SLICE_BYTES):
            h, sizes = shingle_sets(common.column(batch, "text"))
            lo, _ = digests(h, sizes)
            ends = np.cumsum(sizes)
            yield pa.RecordBatch.from_arrays([pa.array(lo.view(np.int64)), pa.array([h[e - n : e].tobytes() for e, n in zip(ends.tolist(), sizes.tolist(), strict=True)], pa.binary())], names=["lo", "shingles"])


def linked(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether two sorted shingle sets reach the similarity; sizes are compared first."""
    if DENOMINATOR * min(len(a), len(b)) < NUMERATOR * max(len(a), len(b)) or not len(a):
        return False
    at = np.searchsorted(b, a)
    both = int((b[np.minimum(at, len(b) - 1)] == a).sum())
    return DENOMINATOR * both >= NUMERATOR * (len(a) + len(b) - both)


def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links among the pairs of whole cells; pairs that found links join already need no check."""
    sets: dict[int, np.ndarray] = {}
    pairs: list[tuple[bytes, bytes]] = []
    for batch in batches:
        for lo, a, b in zip(*(common.column(batch, c).to_pylist() for c in ("lo", "a", "b")), strict=True):
            if lo is None:
                pairs.append((a, b))
            elif lo not in sets:
                sets[lo] = np.frombuffer(a or b"", U)
    root: dict[int, int] = {}

    def find(x: int) -> int:
        while (up := root.get(x, x)) != x:
            root[x] = root.get(up, up)
            x = up
        return x

    left, right = [], []
    for a, b in pairs:
        for x, y in zip(np.frombuffer(a, np.int64).tolist(), np.frombuffer(b, np.int64).tolist(), strict=True):
            i, j = find(x), find(y)
            if i != j and linked(sets[x], sets[y]):
                root[i] = j
                left.append(x)
                right.append(y)
    if left:
        yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], names=["a", "b"])


def components(scratch: common.Scratch, nodes: DataFrame, edges: DataFrame, label: str) -> DataFrame:
    """node, root: least node reachable by ``edges`` (a < b); large and small stars in turn."""
    hashed = F.xxhash64("u", "v")
    mark = lambda df: df.agg(F.count("*"), F.bit_xor(hashed), F.sum(hashed.cast("decimal(20,0)"))).first()
    now = scratch.write(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), f"{label}-0")
    turn, before = 0, mark(now)
    while True:
        both = now.union(now.select("v", "u"))
        least = both.groupBy("u").agg(F.min("v").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.least("m", "u").alias("v"))
        large = large.where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u")
        small = small.select("u", F.col("m").alias("v")).union(small.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))).distinct()
        turn += 1
        after = scratch.write(small, f"{label}-{turn}")
        scratch.drop(f"{label}-{turn - 1}")
        now, last, before = after, before, mark(after)
        if before == last:  # distinct rows: their number, sum and exclusive or of hashes
            break
    roots = now.groupBy("u").agg(F.min("v").alias("root"))
    return nodes.join(roots, nodes["node"] == roots["u"], "left").select("node", F.coalesce("root", "node").alias("root"))


def _both(left: DataFrame, right: DataFrame, names: tuple[list[str], list[str]]) -> DataFrame:
    """Rows of two packed tables under common names, told apart by ``what``."""
    to = "abcde"
    cols = lambda df, own, what: df.select("bucket", F.lit(what).alias("what"), *[F.col(c).alias(to[i]) for i, c in enumerate(own)], *[F.lit(None).cast("binary").alias(to[i]) for i in range(len(own), max(map(len, names)))])
    return cols(left, names[0], 0).unionByName(cols(right, names[1], 1))


def _verified(scratch: common.Scratch, docs: DataFrame, meta: DataFrame, pairs: DataFrame, parts: int, label: str) -> DataFrame:
    """Links (a, b: sets) that join what all links among ``pairs`` (packed by cell) join."""
    pairs = scratch.write(pairs.repartition(parts, "bucket").mapInArrow(_cell_pairs, CELLS), f"{label}-pairs")
    cells = scratch.write(pairs.mapInArrow(_cell_sets, "lo long, bucket int"), f"{label}-cells")
    first = meta.groupBy("lo").agg(F.min("doc_id").alias("doc_id"))
    ids = scratch.write(cells.select("lo").distinct().join(first, "lo").select("doc_id"), f"{label}-wanted")
    # of counted size broadcast, else a shuffled join
    ids = F.broadcast(ids) if ids.count() <= 1_000_000 else ids
    sets = scratch.write(docs.join(ids, docs["doc_id"].eqNullSafe(ids["doc_id"]), "left_semi").select("text").mapInArrow(_sets, "lo long, shingles binary").dropDuplicates(["lo"]), f"{label}-sets")
    brought = cells.join(sets, "lo").select("bucket", "lo", F.col("shingles").alias("a"), F.lit(None).cast("binary").alias("b"))
    facing = brought.unionByName(pairs.select("bucket", F.lit(None).cast("long").alias("lo"), "a", "b"))
    found = scratch.write(facing.repartition(parts, "bucket").mapInArrow(_verify, PAIRS), f"{label}-found")
    for name in ("pairs", "cells", "wanted", "sets"):
        scratch.drop(f"{label}-{name}")
    return found


def _packed_roots(batches: Iterator[pa.RecordBatch], bits: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        node, root = (common.column(batch, c).to_numpy().view(U) for c in ("node", "root"))
        out = _pack((node >> U(64 - bits)).astype(np.int64), [node, root], ["nodes", "roots"])
        if out is not None:
            yield out


ROUNDS = ("next", "other", "all")


def join(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id for each row of ``docs`` (doc_id, text).

    Rows of equal doc_id are documents of their own.  A component's id is its least doc_id;
    of a component of null ids alone it is null, like that of a null id without words."""
    named, least = _classes(docs)
    named = named.join(least.select("class", F.col("head.doc_id").alias("component_id")), "class", "left")
    return named.select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def _classes(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """doc_id, digest, n_shingles, class of each row, and class, head (nameless, doc_id, digest):
    of each class of linked sets the row of least doc_id, null ids last, and of equal ids that of
    least digest; digest is xxhash64 of the text."""
    spark = docs.sparkSession
    parts = common.partitions(spark)
    bits = bucket_bits(parts)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    with common.Scratch(spark, "ngram-join") as scratch:
        meta = scratch.write(rows.select("doc_id", "text", F.xxhash64("text").alias("digest")).mapInArrow(_meta, META), "meta", keep=True)
        index = rows.select("text").mapInArrow(partial(_index, bits=bits), INDEX)
        shared = scratch.write(index.repartition(parts, "bucket").mapInArrow(partial(_shared, bits=bits), SHARED), "shared")
        # a set that can't fill its units is found from its partner's side, or where both are
        # such by single shingles; if there is none, the larger set of a pair finds the other
        oriented = meta.where("scarce").limit(1).count() == 0
        units = meta.select("lo", "n_shingles", "units").mapInArrow(partial(_units, bits=bits), UNITS)
        facing = _both(shared, units, (["keys", "sets", "tags", "equal", "deleted"], ["lo", "band", "size", "filled"]))
        chosen = scratch.write(facing.repartition(parts, "bucket").mapInArrow(partial(_chosen, oriented=oriented, bits=bits), CHOSEN), "chosen")
        nodes = scratch.write(meta.where("n_shingles > 0").select(F.col("lo").alias("node")).distinct(), "nodes")
        root = spark.createDataFrame([], "node long, root long")
        edges = spark.createDataFrame([], PAIRS)
        side = math.isqrt(parts - 1) + 1
        for turn, how in enumerate(ROUNDS):
            # members take their component along, from buckets of sets to buckets of keys
            known = root.where("node <> root").mapInArrow(partial(_packed_roots, bits=bits), "bucket int, nodes binary, roots binary")
            members = _both(shared, known, (["keys", "sets", "tags"], ["nodes", "roots"])).repartition(parts, "bucket").mapInArrow(partial(_annotate, bits=bits), MEMBERS)
            facing = _both(members, chosen, (["keys", "sets", "tags", "roots"], ["keys", "sets", "kinds", "sizes", "least"])).repartition(parts, "bucket")
            pairs = facing.mapInArrow(_candidates(how, oriented, side), CELLS)
            edges = edges.union(_verified(scratch, rows, meta, pairs, parts, f"turn-{turn}"))
            root = scratch.write(components(scratch, nodes, edges, f"components-{turn}"), f"roots-{turn}", keep=how == ROUNDS[-1])
        # a third of all rows may be one set: rows are reduced to one a set before they meet
        named = meta.select("doc_id", "digest", "n_shingles", "lo").join(root, meta["lo"] == root["node"], "left").withColumn("class", F.coalesce("root", "lo"))
        head = F.min(F.struct(F.col("doc_id").isNull().alias("nameless"), "doc_id", "digest")).alias("head")
        least = scratch.write(named.where("n_shingles > 0").groupBy("class").agg(head), "least", keep=True)
        return named.select("doc_id", "digest", "n_shingles", "class"), least


def deduplicate(docs: DataFrame) -> DataFrame:
    """One row of ``docs`` of each component and all rows without words.

    It is the row of least doc_id (null ids last), of equal ids that of the least hash of the
    text, of equal texts that of the least hash of its other columns."""
    _, least = _classes(docs.select("doc_id", "text"))
    rows = docs.select(F.struct("*").alias("row"))  # helper columns can't clash with the table's
    text = F.col("row.text").cast("string")
    wordless = text.isNull() | ~text.rlike(r"[^\x20\x09-\x0D]")
    keyed = rows.where(~wordless).select("row", F.col("row.doc_id").cast("long").alias("id"), F.xxhash64(text).alias("digest"))
    heads = least.select(F.col("head.doc_id").alias("head_id"), F.col("head.digest").alias("head_digest"))
    kept = keyed.join(heads, F.col("id").eqNullSafe(F.col("head_id")) & (F.col("digest") == F.col("head_digest")), "left_semi")
    # copies of a head are reduced within tasks first, so many of them meet in no one task
    one = kept.groupBy("id", "digest").agg(F.min_by("row", F.xxhash64("row")).alias("row"))
    return one.select("row").unionByName(rows.where(wordless)).select("row.*")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join(common.table(spark, sf_dir, "documents"))


ORACLE = r"""
with w as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents),
s as (
  select doc_id, list_distinct(case when len(w) = 0 then []::varchar[] when len(w) < 5 then [array_to_string(w, ' ')]
    else list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i : i + 4], ' ')) end) as s from w),
e as (select doc_id, unnest(s) as g from s),
p as (
  select a.doc_id as a, b.doc_id as b, count(*) as n from e a join e b on a.g = b.g and a.doc_id < b.doc_id group by 1, 2),
links as (
  select a, b from p join s x on x.doc_id = a join s y on y.doc_id = b where 100 * n >= 75 * (len(x.s) + len(y.s) - n)),
sym as (select a, b from links union all select b, a from links),
reach as (
  with recursive r(doc_id, c) as (select doc_id, doc_id from s union select r.doc_id, sym.b from r join sym on sym.a = r.c)
  select doc_id, min(c) as component_id from r group by doc_id)
select doc_id, len(s)::bigint as n_shingles, component_id from s join reach using (doc_id)
"""
