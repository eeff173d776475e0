"""Suffix-array dedup: removes every byte inside a long string that also starts elsewhere.

Sorting all suffixes would move the text hundreds of times, so suffixes are sorted in two tiers.

Tier 1, anchors. A window of WINDOW bytes holds WINDOW - KEY + 1 keys of KEY bytes; the one with the smallest hash
(leftmost of equals) is its anchor. Equal windows have equal anchors at equal places, so a repeated window's anchor is
a repeated key. All windows with anchor a lie in a's context, the bytes from a + KEY - WINDOW to a + WINDOW. The
suffixes at anchors are dealt by sampled splitters of their leading bytes, and each bucket is sorted by multikey
quicksort over the words (leading bytes, key, context). Equal neighbours by context: every window of them is
repeated, all bytes of the context go. Equal by key only: some windows may be.

Tier 2, windows. The windows whose anchor is undecided, and those of one witness of each repeated context whose key
stands in other contexts too, are dealt and sorted in the same way, by leading bytes and the window. Windows are asked
for in parts: only where what all windows of the part share is repeated as well.

A map chunk settles what repeats inside it and sends one row for it, so a passage of a third of all documents comes to
a bucket at most once for each chunk. Keys that a chunk holds often with different contexts are split over all buckets
by context, and a witness row of the key goes to its own bucket, which is how buckets compare across boundaries (equal
leading bytes and keys never straddle two buckets; a range is spread over SPREAD buckets by the key, so a run of blanks
that a third of all suffixes start with does not fill one). Keys, contexts and windows are compared by 64-bit hashes
beside the leading 8 bytes.

Words. Beside the cut, rows are told that hold a long passage of words which another row holds too, however short its
bytes are. Of each SPAN successive windows of PASSAGE_WORDS words the one with the smallest hash is sorted, so any
passage of PASSAGE_WORDS + SPAN - 1 words that two rows share gives both the same window."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import _powers, byte_chunks, materialise, mix, planes, prefix_hash, range_hash, shuffle_count, table, unplanes, word_hashes

WINDOW, KEY = 400, 200
#: The windows of an anchor in so many parts by their starts; what all windows of a part share tells where to look on.
PARTS = 4
#: Rows of a chunk with one key and different contexts from which the key is split; suffixes of a chunk; rows of a bucket.
OFTEN, CHUNK_SUFFIXES, BUCKET_ROWS = 32, 1_500_000, 8000
#: Ranges of leading bytes at most, buckets of a range at least, sampled rows for a range: what the driver holds is bounded.
MAX_RANGES, SPREAD, SAMPLE_ROWS = 1024, 8, 20
#: Words of a window, and how many successive windows one is chosen from: passages of 51 words or more are all met.
PASSAGE_WORDS, SPAN = 44, 8
_STEP = np.uint64(0x9E3779B97F4A7C15)
_SUFFIX, _MULTI, _WITNESS, _SETTLED = range(4)
_PACKED = "bucket int, kind int, lead binary, key binary, context binary, sub0 binary, sub1 binary, doc binary, text binary, pos binary"
_COLUMNS = (("lead", np.uint64), ("key", np.uint64), ("context", np.uint64), ("sub0", np.uint64), ("sub1", np.uint64), ("doc", np.int64), ("text", np.int64), ("pos", np.int32))
#: Bits of a flag: the whole context goes; the windows of parts 0 to 3 must be compared.
COVERS, UNDECIDED = 1, 30
#: The row holds a passage of words that another row holds.
PASSAGE = 64
_NOT_BLANK = np.ones(256, bool)
_NOT_BLANK[[32, 9, 10, 11, 12, 13]] = False


def multikey_quicksort(words: list[np.ndarray], small: int = 2048) -> np.ndarray:
    """The order of rows by their words, first word first: rows are parted into less, equal and greater by a pivot's
    word, and equal ones go on with the next word; small runs are sorted at once."""
    n = len(words[0])
    out, at, stack = np.empty(n, np.int64), 0, [(np.arange(n), 0)]
    while stack:
        rows, depth = stack.pop()
        if not len(rows):
            continue
        if depth == len(words) or len(rows) <= small:
            if depth < len(words):
                rows = rows[np.lexsort([w[rows] for w in words[depth:][::-1]])]
            out[at : at + len(rows)] = rows
            at += len(rows)
            continue
        w = words[depth][rows]
        pivot = np.sort(w[[0, len(w) // 4, len(w) // 2, 3 * len(w) // 4, -1]])[2]
        less, equal = w < pivot, w == pivot
        stack += [(rows[~less & ~equal], depth), (rows[equal], depth + 1), (rows[less], depth)]
    return out


def _lead(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    out = np.zeros(len(at), np.uint64)
    for i in range(8):
        out |= data[at + i].astype(np.uint64) << np.uint64(56 - 8 * i)
    return out


def window_anchors(data: np.ndarray, off: np.ndarray, h: np.ndarray, window: int, key: int) -> tuple[np.ndarray, np.ndarray]:
    """Starts of all windows inside the documents (document i from off[i] to off[i + 1]), and each one's anchor."""
    n = len(data)
    long = np.flatnonzero(np.diff(off) >= window)
    if not len(long):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    at = np.arange(n - key + 1)
    bits = np.uint64(int(n).bit_length())
    low = ((range_hash(h, at, at + key) >> bits) << bits) | at.astype(np.uint64)
    width, span = window - key + 1, 1
    while 2 * span <= width:
        low = np.minimum(low[: len(low) - span], low[span:])
        span *= 2
    if span < width:
        low = np.minimum(low[: len(low) - (width - span)], low[width - span :])
    first, last = off[long], off[long + 1] - window
    starts = np.repeat(first - np.concatenate([[0], np.cumsum(last - first + 1)[:-1]]), last - first + 1) + np.arange((last - first + 1).sum())
    return starts, (low[starts] & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)


def anchors(data: np.ndarray, off: np.ndarray, h: np.ndarray, window: int, key: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of all anchors in data, and the document of each."""
    _, a = window_anchors(data, off, h, window, key)
    a = a[np.concatenate([[True], a[1:] != a[:-1]])] if len(a) else a
    return a, np.searchsorted(off, a, side="right") - 1


def _subs(h: np.ndarray, a: np.ndarray, first: np.ndarray, last: np.ndarray, window: int, key: int) -> tuple[np.ndarray, np.ndarray]:
    """For each anchor and part, 32 bits of a hash of the bytes that all windows of the part share; 0: it has no window."""
    step, out = (window - key) // PARTS, []
    for q in range(PARTS):
        lo = a - step * q
        hi = lo + window - (step if q < PARTS - 1 else window - key - step * q)
        ok = (lo >= first) & (hi <= last)
        f = range_hash(h, np.where(ok, lo, first), np.where(ok, hi, first)) >> np.uint64(32)
        out.append(np.where(ok, f | np.uint64(1), np.uint64(0)))
    return out[0] << np.uint64(32) | out[1], out[2] << np.uint64(32) | out[3]


def _rows(kind: int, buckets: np.ndarray, cols: list) -> list:
    """One packed row for each bucket."""
    order = np.argsort(buckets, kind="stable")
    buckets, cols = buckets[order], [c[order] for c in cols]
    cut = np.concatenate([[0], np.flatnonzero(buckets[1:] != buckets[:-1]) + 1, [len(buckets)]]) if len(buckets) else [0]
    return [(int(buckets[lo]), kind, *[planes(c[lo:hi]) for c in cols]) for lo, hi in zip(cut[:-1], cut[1:], strict=True)]


def _batch(rows: list) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) if rows else [[]] * 10
    kinds = [pa.int32(), pa.int32(), *[pa.binary()] * 8]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["bucket", "kind", "lead", "key", "context", "sub0", "sub1", "doc", "text", "pos"])


def _firsts(*words):
    new = np.ones(len(words[0]), bool)
    new[1:] = np.logical_or.reduce([w[1:] != w[:-1] for w in words])
    return new


def _combine(cols: list, splitters: np.ndarray, spread: int) -> list:
    """A chunk's suffixes as packed rows: repeated (key, context) settled but for one row, frequent keys split."""
    if not len(cols[0]):
        return []
    order = np.lexsort((cols[2], cols[1]))
    lead, key, ctx, _, _, doc, *_ = cols = [c[order] for c in cols]
    buckets = (len(splitters) + 1) * spread
    new = _firsts(key, ctx)
    size = np.diff(np.append(np.flatnonzero(new), len(key)))
    multi = np.repeat(size > 1, size)
    rows = _rows(_SETTLED, (mix(doc[~new].view(np.uint64)) % np.uint64(buckets)).astype(np.int64), [c[~new] for c in cols])
    cols, multi = [c[new] for c in cols], multi[new]
    lead, key, ctx = cols[:3]
    begin = np.flatnonzero(_firsts(key))
    size = np.diff(np.append(begin, len(key)))
    often = np.repeat(size >= OFTEN, size)
    own = np.searchsorted(splitters, lead, side="right") * spread + (mix(key) % np.uint64(spread)).astype(np.int64)
    bucket = np.where(often, (mix(ctx ^ key) % np.uint64(buckets)).astype(np.int64), own)
    part = lambda m: [c[m] for c in cols]
    rows += _rows(_SUFFIX, bucket[~multi], part(~multi)) + _rows(_MULTI, bucket[multi], part(multi))
    tell = begin[size >= OFTEN]
    witness = np.zeros(len(key), bool)
    witness[tell] = True
    # A witness goes where the key's own rows are, and where they are split to (there each row is told by OFTEN itself).
    rows += _rows(_WITNESS, own[witness], part(witness))
    split = often & ~witness
    lone = np.concatenate([tell, np.flatnonzero(split)])
    return rows + _rows(_WITNESS, bucket[lone], part(lone))


def _scan(splitters: np.ndarray, spread: int, window: int, key: int):
    def run(batches):
        held, n = [[] for _ in range(8)], 0
        for b in batches:
            ids, texts = b.column("doc").to_numpy(), b.column("text_id").to_numpy()
            for lo, off, data in byte_chunks(b.column("text")):
                h = prefix_hash(data)
                a, d = anchors(data, off, h, window, key)
                if not len(a):
                    continue
                left, right = np.maximum(off[d], a + key - window), np.minimum(off[d + 1], a + window)
                ctx = mix(range_hash(h, left, right) + (a - left).astype(np.uint64) * _STEP)
                for col, x in zip(held, (_lead(data, a), range_hash(h, a, a + key), ctx, *_subs(h, a, off[d], off[d + 1], window, key), ids[lo + d], texts[lo + d], (a - off[d]).astype(np.int32)), strict=True):
                    col.append(x)
                n += len(a)
                if n >= CHUNK_SUFFIXES:
                    yield _batch(_combine([np.concatenate(c) for c in held], splitters, spread))
                    held, n = [[] for _ in range(8)], 0
        if n:
            yield _batch(_combine([np.concatenate(c) for c in held], splitters, spread))

    return run


def _unpack(t: pa.Table, *kinds) -> list[np.ndarray]:
    kind = t.column("kind").to_pylist()
    cols = {c: t.column(c).to_pylist() for c, _ in _COLUMNS}
    out = [np.concatenate([unplanes(x, d) for x, k in zip(cols[c], kind, strict=True) if k in kinds] or [np.zeros(0, d)]) for c, d in _COLUMNS]
    sizes = [(k, len(x) // 8) for x, k in zip(cols["key"], kind, strict=True) if k in kinds]
    return [*out, np.repeat(np.array([k for k, _ in sizes], np.int64), np.array([s for _, s in sizes], np.int64))]


def _flag_suffixes(t: pa.Table) -> pa.Table:
    """A bucket's suffixes in order: those whose context or key stands beside an equal one."""
    lead, key, ctx, sub0, sub1, doc, text, pos, kind = _unpack(t, _SUFFIX, _MULTI, _WITNESS)
    real = kind != _WITNESS
    order = multikey_quicksort([lead, key, ctx, (~real).astype(np.uint64)])
    lead, key, ctx, sub0, sub1, doc, text, pos, kind = (c[order] for c in (lead, key, ctx, sub0, sub1, doc, text, pos, kind))
    act = np.zeros(len(key), np.int32)
    if len(key):
        real = kind != _WITNESS
        k_new, c_new = _firsts(lead, key), _firsts(lead, key, ctx)
        k_run, c_run = np.cumsum(k_new) - 1, np.cumsum(c_new) - 1
        rows = np.bincount(c_run, weights=real)[c_run]
        again = (rows > 1) | (np.bincount(c_run, weights=kind == _MULTI)[c_run] > 0)
        told = np.bincount(k_run, weights=~real)[k_run] > 0  # rows of this key stand in other buckets
        act[again] |= COVERS
        one = np.flatnonzero(c_new)  # a row of each context
        for q in range(PARTS):
            sub = ((sub0, sub1)[q // 2][one] >> np.uint64(32 * (1 - q % 2))) & np.uint64(0xFFFFFFFF)
            _, group, size = np.unique(mix(sub ^ mix(k_run[one].astype(np.uint64))), return_inverse=True, return_counts=True)
            act[one[(sub > 0) & ((size[group] > 1) | told[one])]] |= 2 << q
        act[~real] = 0
    keep = act > 0
    s = _unpack(t, _SETTLED)
    cat = lambda a, b, k: pa.array(np.concatenate([a[keep], b]), k)
    return pa.table({"doc": cat(doc, s[5], pa.int64()), "text_id": cat(text, s[6], pa.int64()), "pos": cat(pos, s[7], pa.int32()), "act": cat(act, np.full(len(s[5]), COVERS, np.int32), pa.int32())})


def _union(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Disjoint intervals, touching ones joined."""
    if not len(lo):
        return lo, hi
    order = np.argsort(lo, kind="stable")
    lo, hi = lo[order], np.maximum.accumulate(hi[order])
    new = np.concatenate([[True], lo[1:] > hi[:-1]])
    return lo[new], hi[np.append(np.flatnonzero(new)[1:] - 1, len(hi) - 1)]


def _second_tier(splitters: np.ndarray, spread: int, window: int, key: int):
    """Windows whose anchor asks for their part, as packed rows."""
    step = (window - key) // PARTS

    def run(batches):
        held, n = [[] for _ in range(8)], 0
        for b in batches:
            ids, texts = b.column("doc").to_numpy(), b.column("text_id").to_numpy()
            marks = b.column("marks").to_pylist()
            for lo, off, data in byte_chunks(b.column("text")):
                h = prefix_hash(data)
                asks = np.zeros(len(data) + 1, np.int64)
                for i in range(len(off) - 1):
                    m = np.array(marks[lo + i], np.int64)
                    np.bitwise_or.at(asks, (m >> 8) + off[i], m & 255)
                s, a = window_anchors(data, off, h, window, key)
                own = (asks[a] >> (1 + np.minimum((a - s) // step, PARTS - 1))) & 1 > 0
                s = s[own]
                if not len(s):
                    continue
                d = np.searchsorted(off, s, side="right") - 1
                for col, x in zip(held, (_lead(data, s), range_hash(h, s, s + window), *np.zeros((3, len(s)), np.uint64), ids[lo + d], texts[lo + d], (s - off[d]).astype(np.int32)), strict=True):
                    col.append(x)
                n += len(s)
                if n >= CHUNK_SUFFIXES:
                    yield _batch(_combine([np.concatenate(c) for c in held], splitters, spread))
                    held, n = [[] for _ in range(8)], 0
        if n:
            yield _batch(_combine([np.concatenate(c) for c in held], splitters, spread))

    return run


def _flag_windows(t: pa.Table) -> pa.Table:
    """Runs (lo, hi) of starts of repeated windows for each document."""
    lead, key, _, _, _, doc, text, pos, kind = _unpack(t, _SUFFIX, _MULTI)
    order = multikey_quicksort([lead, key])
    lead, key, doc, text, pos, kind = (c[order] for c in (lead, key, doc, text, pos, kind))
    run = np.cumsum(_firsts(lead, key)) - 1 if len(key) else np.zeros(0, np.int64)
    again = ((np.bincount(run) > 1) | (np.bincount(run, weights=kind == _MULTI) > 0))[run] if len(key) else np.zeros(0, bool)
    s = _unpack(t, _SETTLED)
    return pa.table({"doc": pa.array(np.concatenate([doc[again], s[5]])), "text_id": pa.array(np.concatenate([text[again], s[6]])), "start": pa.array(np.concatenate([pos[again], s[7]]))})


def _cut(window: int, key: int):
    def run(batches):
        for b in batches:
            out = [[], [], [], [], []]
            for text, marks, start in zip(*(b.column(c).to_pylist() for c in ("text", "marks", "start")), strict=True):
                data = (text or "").encode()
                m = np.array(marks or [], np.int64)
                p = m[(m & COVERS) > 0] >> 8
                s = np.array(start or [], np.int64)
                lo, hi = _union(np.concatenate([np.maximum(0, p + key - window), s]), np.concatenate([np.minimum(len(data), p + window), s + window]))
                at, kept = 0, []
                for x, y in zip(lo.tolist(), hi.tolist(), strict=True):
                    kept.append(data[at:x])
                    at = y
                kept = b"".join([*kept, data[at:]])
                for col, x in zip(out, (len(data), len(data) - len(kept), len(lo), kept, [[int(x), int(y)] for x, y in zip(lo, hi, strict=True)]), strict=True):
                    col.append(x)
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.list_(pa.list_(pa.int64())))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *[pa.array(c, k) for c, k in zip(out, kinds, strict=True)], b.column("shared_passage")], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept", "spans", "shared_passage"])

    return run


def passage_windows(words: np.ndarray, at: np.ndarray, size: int, span: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the chosen windows of `size` words and the row of each; row i has the words at[i] to at[i + 1].

    Rows of fewer than size + span - 1 words have none: no passage of that length fits."""
    n, rows = len(words), np.flatnonzero(np.diff(at) >= size + span - 1)
    if not len(rows):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    up, down = _powers(n + 1)
    h = np.zeros(n + 1, np.uint64)
    np.cumsum(mix(words) * up[:n], out=h[1:])
    start = np.arange(n - size + 1)
    full = mix((h[start + size] - h[start]) * down[start])
    bits = np.uint64(int(n).bit_length())
    low = ((full >> bits) << bits) | start.astype(np.uint64)
    wide = 1
    while wide < span:
        step = min(wide, span - wide)
        low = np.minimum(low[: len(low) - step], low[step:])
        wide += step
    first, last = at[rows], at[rows + 1] - size - span + 1
    length = last - first + 1
    begin = np.repeat(first - (np.cumsum(length) - length), length) + np.arange(length.sum())
    chosen = (low[begin] & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
    chosen = chosen[np.concatenate([[True], chosen[1:] != chosen[:-1]])]
    return full[chosen], np.searchsorted(at, chosen, side="right") - 1


_TOLD = "bucket int, kind int, hash binary, place binary, doc binary, text binary"


def _scan_passages(buckets: int, size: int, span: int):
    """Chosen windows as packed rows: what two rows of a chunk share is told at once, and one witness goes on."""

    def batch(rows: list) -> pa.RecordBatch:
        cols = list(zip(*rows, strict=True)) if rows else [[]] * 6
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.int32(), pa.int32(), *[pa.binary()] * 4), strict=True)], names=["bucket", "kind", "hash", "place", "doc", "text"])

    def flush(held: list) -> pa.RecordBatch:
        hashes, row, doc, text = (np.concatenate(c) for c in held)
        order = np.lexsort((row, hashes))
        hashes, row, doc, text = hashes[order], row[order], doc[order], text[order]
        keep = _firsts(hashes, row)
        hashes, row, doc, text = hashes[keep], row[keep], doc[keep], text[keep]
        first = np.flatnonzero(_firsts(hashes))
        count = np.diff(np.append(first, len(hashes)))
        several = np.repeat(count > 1, count)
        rows: list = []
        told = several.nonzero()[0]
        told = told[np.unique(row[told], return_index=True)[1]]  # each row once
        for kind, own in ((_SETTLED, told), (_WITNESS, first[count > 1]), (_SUFFIX, np.flatnonzero(~several))):
            where = mix(doc[own].view(np.uint64)) if kind == _SETTLED else hashes[own]
            bucket = (((where >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)).astype(np.int64)
            by = np.argsort(bucket, kind="stable")
            own, bucket = own[by], bucket[by]
            cut = np.concatenate([[0], np.flatnonzero(np.diff(bucket)) + 1, [len(bucket)]]) if len(bucket) else [0]
            for lo, hi in zip(cut[:-1], cut[1:], strict=True):
                part = own[lo:hi]
                if kind == _WITNESS:
                    rows.append((int(bucket[lo]), kind, planes(hashes[part]), b"", b"", b""))
                else:  # rows as places in a list of the part's own
                    _, names, place = np.unique(row[part], return_index=True, return_inverse=True)
                    rows.append((int(bucket[lo]), kind, planes(hashes[part]), planes(place.astype(np.uint32)), planes(doc[part[names]]), planes(text[part[names]])))
        return batch(rows)

    def run(batches):
        held, n, seen = [[], [], [], []], 0, 0
        for b in batches:
            ids, texts = b.column("doc").to_numpy(), b.column("text_id").to_numpy()
            for lo, at, words in word_hashes(b.column("text"), _NOT_BLANK):
                hashes, row = passage_windows(words, at, size, span)
                for col, x in zip(held, (hashes, seen + lo + row, ids[lo + row], texts[lo + row]), strict=True):
                    col.append(x)
                n += len(hashes)
                if n >= CHUNK_SUFFIXES:
                    yield flush(held)
                    held, n = [[], [], [], []], 0
            seen += b.num_rows
        if n:
            yield flush(held)

    return run


def _tell_passages(t: pa.Table) -> pa.Table:
    """doc, text_id of a bucket's rows with a window that stands beside an equal one."""
    kind = t.column("kind").to_pylist()
    places = t.column("place").to_pylist()

    def take(c, d, of):
        parts = [(unplanes(x, d), p) for x, p, k in zip(t.column(c).to_pylist(), places, kind, strict=True) if k == of]
        return np.concatenate([x if c == "hash" else x[unplanes(p, np.uint32)] for x, p in parts] or [np.zeros(0, d)])

    hashes, doc, text = take("hash", np.uint64, _SUFFIX), take("doc", np.int64, _SUFFIX), take("text", np.int64, _SUFFIX)
    order = multikey_quicksort([hashes])
    hashes, doc, text = hashes[order], doc[order], text[order]
    first = np.flatnonzero(_firsts(hashes)) if len(hashes) else np.zeros(0, np.int64)
    count = np.diff(np.append(first, len(hashes)))
    known = take("hash", np.uint64, _WITNESS)
    shared = np.repeat((count > 1) | np.isin(hashes[first], known), count) if len(hashes) else np.zeros(0, bool)
    doc, text = np.append(doc[shared], take("doc", np.int64, _SETTLED)), np.append(text[shared], take("text", np.int64, _SETTLED))
    if len(doc):
        order = np.lexsort((text, doc))
        doc, text = doc[order], text[order]
        keep = _firsts(doc, text)
        doc, text = doc[keep], text[keep]
    return pa.table({"doc": pa.array(doc, pa.int64()), "text_id": pa.array(text, pa.int64())})


def _splitters(docs: DataFrame, n: int, ranges: int) -> np.ndarray:
    """Leading bytes that cut the suffixes into about equal ranges, from 4 places of about SAMPLE_ROWS rows a range."""
    if ranges < 2:
        return np.zeros(0, np.uint64)
    rows = SAMPLE_ROWS * ranges
    data = F.col("text").cast("binary")
    spots = F.explode(F.transform(F.sequence(F.lit(1), F.lit(4)), lambda i: F.pmod(F.xxhash64("text", i), F.greatest(F.octet_length("text") - 8, F.lit(1))).cast("int")))
    sample = docs.sample(min(1.0, rows / max(n, 1)), seed=7).limit(2 * rows).select(data.alias("b"), spots.alias("at")).select(F.expr("substring(b, at + 1, 8)").alias("b"))
    leads = np.sort(np.array([int.from_bytes(bytes(r["b"]).ljust(8, b"\0"), "big") for r in sample.collect()], np.uint64))
    return np.unique(leads[np.linspace(0, len(leads) - 1, ranges + 1).astype(int)[1:-1]]) if len(leads) else np.zeros(0, np.uint64)


def remove_repeats(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, key: int = KEY, passage_words: int = PASSAGE_WORDS, span: int = SPAN) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept (binary), spans ([from, to) byte pairs), shared_passage for each row of df.

    A byte goes if a string of `window` bytes that covers it also starts at any other place of any row, its own
    included. Texts are UTF-8 bytes; cutting may split a character, so `kept` is binary. Null text is empty; texts
    shorter than `window` stay whole. Rows that repeat an id are documents each, equal rows too, and equal rows lose
    all their bytes from `window` on. Null ids take part. Other columns are not read.

    shared_passage is 1 where the row holds words (between ASCII white space, A-Z lower-cased) that stand in the same
    order in another row as well: always from passage_words + span - 1 of them on, never below passage_words. Such
    passages are told, not cut: they may be shorter than `window` bytes."""
    spark = df.sparkSession
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    docs = df.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(id_col).cast("long"), F.lit(-1)).alias("doc"), F.xxhash64(text).alias("text_id"), text.alias("text"))
    n = docs.select("doc_id").count()
    buckets = max(64, 2 * shuffle_count(spark), n // BUCKET_ROWS)
    splitters = _splitters(docs, n, min(MAX_RANGES, buckets // SPREAD))
    spread = -(-buckets // (len(splitters) + 1))
    long = docs.filter(F.octet_length("text") >= window)
    first = long.select("doc", "text_id", "text").mapInArrow(_scan(splitters, spread, window, key), _PACKED)
    flags = first.groupBy("bucket").applyInArrow(_flag_suffixes, "doc long, text_id long, pos int, act int")
    wordy = docs.filter(F.octet_length("text") >= 2 * (passage_words + span) - 3).select("doc", "text_id", "text")
    told = wordy.mapInArrow(_scan_passages(buckets, passage_words, span), _TOLD).groupBy("bucket").applyInArrow(_tell_passages, "doc long, text_id long")
    marks = materialise(flags.select("doc", "text_id", F.expr("pos * 256L + act").alias("mark"))).unionByName(materialise(told).select("doc", "text_id", F.lit(PASSAGE).cast("long").alias("mark")))
    # Sets: rows that repeat an id and a text, null ids too, have one list of places between them.
    act = F.col("mark").bitwiseAND(F.lit(255))
    per_row = marks.groupBy("doc", "text_id").agg(F.collect_set(F.when(act != PASSAGE, F.col("mark"))).alias("marks"), F.max(act.bitwiseAND(F.lit(UNDECIDED))).alias("open"), F.max((act == PASSAGE).cast("int")).alias("shared_passage"))
    flagged = materialise(docs.join(per_row.hint("shuffle_hash"), ["doc", "text_id"], "left").withColumn("shared_passage", F.coalesce("shared_passage", F.lit(0))))
    pending = flagged.filter("open > 0").select("doc", "text_id", "text", "marks")
    windows = pending.mapInArrow(_second_tier(splitters, spread, window, key), _PACKED).groupBy("bucket").applyInArrow(_flag_windows, "doc long, text_id long, start int")
    starts = materialise(windows.groupBy("doc", "text_id").agg(F.collect_set("start").alias("start")))
    rest = flagged.filter("open is null or open = 0").withColumn("start", F.lit(None).cast("array<int>"))
    both = rest.unionByName(flagged.filter("open > 0").join(starts.hint("shuffle_hash"), ["doc", "text_id"], "left"))
    return both.select("doc_id", "text", "marks", "start", "shared_passage").mapInArrow(_cut(window, key), "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary, spans array<array<long>>, shared_passage int")


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = remove_repeats(table(spark, sf_dir, "documents"))
    return cut.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"), "shared_passage")
