"""Best-fit packing of token sequences, improved by swaps that raise the sum of squared fills."""

from __future__ import annotations

import sys
import unicodedata
import zlib
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import _powers, fresh, give_back, materialise, mix, table

CAPACITY, END_ID, VOCABULARY = 1024, 2, "byte_bpe_50k.json"
#: Pieces that one task packs together; a bin under this fill is packed again with other tasks' open bins.
SHARD_PIECES, OPEN_BELOW = 4096, 0.97
#: Pre-tokens that a worker knows, about 30 bytes each, and how many of them wait to be sorted in with the others.
_CACHE_ENTRIES, _LATE_ENTRIES = 800_000, 32_768
#: Texts that are encoded together: so many rows, and characters unless one text alone has more.
ENCODE_ROWS, ENCODE_CHARS = 1000, 1 << 19
#: Steps that an order is counted in; bits for the number of a piece in its document.
ORDER_STEPS, PIECE_BITS = 65_536, 21


_CLASSES: list[np.ndarray] = []
_OTHER, _LETTER, _NUMBER, _SPACE = range(4)


def _classes() -> np.ndarray:
    """The pre-tokenizer's class of every character."""
    if not _CLASSES:
        kind = {"L": _LETTER, "N": _NUMBER}
        c = np.array([kind.get(unicodedata.category(chr(i))[0], _OTHER) for i in range(0x110000)], np.uint8)
        c[[*range(9, 14), 32, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]] = _SPACE
        _CLASSES.append(c)
    return _CLASSES[0]


def pre_token_starts(text: np.ndarray, docs: np.ndarray) -> np.ndarray:
    """Where the pre-tokens of byte-level BPE start, for the characters of several texts; docs: where each text starts."""
    n = len(text)
    kind = _classes()[text]
    start = np.ones(n, bool)
    start[1:] = kind[1:] != kind[:-1]
    start[docs[docs < n]] = True
    inner = np.ones(n, bool)
    inner[docs[docs < n]] = False
    # The last white space before something else stands apart, and a blank there belongs to what follows.
    after = np.flatnonzero((kind[1:] != _SPACE) & (kind[:-1] == _SPACE) & inner[1:]) + 1
    start[after - 1] = True
    start[after[text[after - 1] == 32]] = False
    # English contractions.
    quote = np.flatnonzero(start & (text == 39))
    if len(quote):
        pad = np.append(text, [0, 0])
        apart = np.append(~inner, [True, True])
        a, b = pad[quote + 1], pad[quote + 2]
        one = np.isin(a, [ord(x) for x in "stmd"]) & ~apart[quote + 1]
        two = (((a == ord("r")) | (a == ord("v"))) & (b == ord("e")) | (a == ord("l")) & (b == ord("l"))) & ~apart[quote + 1] & ~apart[quote + 2]
        start = np.append(start, [True, True, True])
        for at, size in ((quote[one], 2), (quote[two], 3)):
            start[at + 1] = False
            start[at + size - 1] = False
            start[at + size] = True
        start = start[:n]
    return np.flatnonzero(start)


class CachedTokenizer:
    """Token ids of many texts at once: pre-tokens are cut and hashed as arrays, and the model of tokenizers encodes
    each different one once. A text that holds one of the file's added tokens goes through tokenizers as a whole."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.model = self.whole.model
        self.added = [t.content for t in self.whole.get_added_tokens_decoder().values()]
        self._forget()
        # The byte-level alphabet: printable Latin-1 bytes stand for themselves, the others for characters from 256 on.
        plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
        self.letters = {i: 256 + k for k, i in enumerate(i for i in range(256) if i not in plain)}
        self.blank = chr(self.letters[32])

    def _forget(self) -> None:
        # Hashes of known pre-tokens, ascending, and where their ids stand: a large table and one of those found lately.
        self.tables = [(np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64))] * 2
        self.ids = bytearray()

    def _encode(self, piece: str) -> bytes:
        if piece.isascii() and piece.isprintable():  # of these only the blank has another letter
            spelled = piece.replace(" ", self.blank)
        else:
            spelled = piece.encode().decode("latin-1").translate(self.letters)
        ids = array("I", [t.id for t in self.model.tokenize(spelled)])
        if sys.byteorder == "big":
            ids.byteswap()
        return ids.tobytes()

    def encode(self, texts: list) -> list[np.ndarray]:
        """The ids of each text; null has none."""
        out, lo, chars = [], 0, 0
        for i, t in enumerate(texts):  # a bounded number of characters at once, but whole texts
            if chars and chars + len(t or "") > ENCODE_CHARS:
                out += self._encode_some(texts[lo:i])
                lo, chars = i, 0
            chars += len(t or "")
        return out + self._encode_some(texts[lo:])

    def _encode_some(self, texts: list) -> list[np.ndarray]:
        texts = [t or "" for t in texts]
        marked = [i for i, t in enumerate(texts) if any(a in t for a in self.added)]
        apart = {i: np.array(self.whole.encode(texts[i], add_special_tokens=False).ids, "<u4") for i in marked}
        out = self._encode_plain(["" if i in apart else t for i, t in enumerate(texts)])
        return [apart.get(i, x) for i, x in enumerate(out)]

    def _places(self, hashes: np.ndarray, piece) -> tuple[np.ndarray, np.ndarray]:
        """Where the ids of the pre-tokens with these hashes (ascending) begin, and how many they are; piece(k) is the k-th."""
        if sum(len(t[0]) for t in self.tables) > _CACHE_ENTRIES:
            self._forget()
        begin, length = np.full(len(hashes), -1, np.int64), np.zeros(len(hashes), np.int64)
        for keys, at, n in self.tables:
            if len(keys):
                spot = np.minimum(np.searchsorted(keys, hashes), len(keys) - 1)
                hit = keys[spot] == hashes
                begin[hit], length[hit] = at[spot[hit]], n[spot[hit]]
        new = np.flatnonzero(begin < 0)
        for k in new.tolist():
            own = self._encode(piece(k))
            begin[k], length[k] = len(self.ids) // 4, len(own) // 4
            self.ids += own
        large, late = self.tables
        late = self._merged(late, (hashes[new], begin[new], length[new]))
        if len(late[0]) > _LATE_ENTRIES:
            large, late = self._merged(large, late), tuple(x[:0] for x in late)
        self.tables = [large, late]
        return begin, length

    @staticmethod
    def _merged(a: tuple, b: tuple) -> tuple:
        if not len(b[0]):
            return a
        order = np.argsort(np.concatenate([a[0], b[0]]), kind="stable")
        return tuple(np.concatenate([x, y])[order] for x, y in zip(a, b, strict=True))

    def _encode_plain(self, texts: list[str]) -> list[np.ndarray]:
        size = np.array([len(t) for t in texts], np.int64)
        off = np.concatenate([[0], np.cumsum(size)])
        text = np.frombuffer("".join(texts).encode("utf-32-le"), "<u4")
        if not len(text):
            return [np.zeros(0, "<u4")] * len(texts)
        lo = pre_token_starts(text, off[:-1])
        hi = np.append(lo[1:], len(text))
        up, down = _powers(len(text) + 1)
        h = np.zeros(len(text) + 1, np.uint64)
        np.cumsum(mix(text + np.uint64(1)) * up[: len(text)], out=h[1:])
        one, first, inverse = np.unique(mix((h[hi] - h[lo]) * down[lo]), return_index=True, return_inverse=True)
        begin, length = self._places(one, lambda k: text[lo[first[k]] : hi[first[k]]].tobytes().decode("utf-32-le"))
        flat = np.frombuffer(self.ids, "<u4")
        n = length[inverse]
        end = np.cumsum(n)
        out = flat[np.repeat(begin[inverse] - (end - n), n) + np.arange(end[-1])]
        cut = np.concatenate([[0], end])[np.searchsorted(lo, off)]
        return [out[a:b] for a, b in zip(cut[:-1], cut[1:], strict=True)]


def tokenized_pieces(df: DataFrame, tokenizer_path: str | None = None, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, end_id: int = END_ID, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 for every piece of every row; the end id closes each document.

    keep: whole-number columns of df that each piece carries on.

    A document over capacity is cut into pieces of capacity, the first of which takes the remainder. Null or empty
    text: one piece with the end id alone."""

    def run(batches):
        give_back()
        if tokenizer_path is None:
            from facetgraph import _tokenizer_assets

            path = _tokenizer_assets.path(VOCABULARY)
        else:
            path = tokenizer_path
        tok, end = CachedTokenizer(path), np.array([end_id], "<u4")
        for b in batches:
            for lo in range(0, b.num_rows, ENCODE_ROWS):
                part = b.slice(lo, ENCODE_ROWS)
                row, piece, start, length, crc = [], [], [], [], []
                for i, x in enumerate(tok.encode(part.column(1).to_pylist())):
                    x = np.append(x, end)
                    n, at, k = len(x), 0, 0
                    while at < n:
                        size = ((n - 1) % capacity + 1) if at == 0 else capacity
                        row.append(i)
                        piece.append(k)
                        start.append(at)
                        length.append(size)
                        crc.append(zlib.crc32(x[at : at + size].tobytes()))
                        at, k = at + size, k + 1
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(row, pa.int64())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64()), *[part.column(2 + k).take(pa.array(row, pa.int64())) for k in range(len(keep))]], names=["doc_id", "piece", "start", "length", "ids_crc32", *keep])
        del tok
        give_back()

    return df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), *[F.col(c).cast("long").alias(c) for c in keep]).mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long" + "".join(f", {c} long" for c in keep))


def best_fit(sizes: np.ndarray, capacity: int) -> list[list[int]]:
    """Best-fit decreasing: each item into the fullest bin that takes it. A bit for each room that some bin has."""
    bins: list[list[int]] = []
    by_room: list[list[int]] = [[] for _ in range(capacity + 1)]
    mask = 0
    for i in np.argsort(-sizes, kind="stable").tolist():
        s = int(sizes[i])
        fit = mask >> s
        if fit:
            room = s + (fit & -fit).bit_length() - 1
            b = by_room[room].pop()
            if not by_room[room]:
                mask &= ~(1 << room)
            bins[b].append(i)
            room -= s
        else:
            b, room = len(bins), capacity - s
            bins.append([i])
        if room:
            by_room[room].append(b)
            mask |= 1 << room
    return bins


def _takes(size: np.ndarray, items: list[int]) -> tuple[np.ndarray, list[tuple]]:
    """All sums of one or two of the items, ascending, and items for each."""
    if len(items) <= 16:  # as most bins: faster without arrays
        found, pairs = {}, [(int(size[i]), i) for i in items]
        for a, i in pairs:
            found.setdefault(a, (i,))
        for k, (a, i) in enumerate(pairs):
            for b, j in pairs[:k]:
                found.setdefault(a + b, (i, j))
        sums = sorted(found)
        return np.array(sums), [found[x] for x in sums]
    own = np.array(items)
    values, first, count = np.unique(size[own], return_index=True, return_counts=True)
    at = own[first].tolist()
    a, b = np.triu_indices(len(values), 1)
    found = {int(v): (i,) for v, i in zip(values, at, strict=True)}
    sums, where = np.unique(values[a] + values[b], return_index=True)
    for v, k in zip(sums.tolist(), where.tolist(), strict=True):
        found.setdefault(v, (at[a[k]], at[b[k]]))
    for v, n in zip(values.tolist(), count.tolist(), strict=True):
        if n > 1:
            found.setdefault(2 * v, tuple(own[size[own] == v][:2].tolist()))
    sums = sorted(found)
    return np.array(sums), [found[x] for x in sums]


def swap_search(bins: list[list[int]], sizes: np.ndarray, capacity: int) -> list[list[int]]:
    """Tries to empty the least filled bins: moves an item, exchanges one for one or two for one with other underfull
    bins, each time what takes most tokens. Each step takes tokens from a bin into a fuller one, so the sum of squared
    fills rises. The search ends when no step is left for any bin, or when the tokens need all bins that are left."""
    size = np.asarray(sizes, np.int64)
    bins = [list(b) for b in bins if b]
    fill = np.array([size[b].sum() for b in bins], np.int64)
    of = np.zeros(len(size), np.int64)
    for b, items in enumerate(bins):
        of[items] = b
    in_bin = np.array(sorted(i for b, f in zip(bins, fill, strict=True) if f < capacity for i in b), np.int64)  # full bins stay as they are
    least, live = -(-int(fill.sum()) // capacity), len(bins)
    moved = True
    while moved and live > least:
        moved = False
        for victim in np.argsort(fill, kind="stable").tolist():
            while bins[victim] and fill[victim] < capacity and live > least:
                open_ = (fill >= fill[victim]) & (fill < capacity) & (fill > 0)
                open_[victim] = False
                into = np.flatnonzero(open_)
                if not len(into):
                    break
                sums, which = _takes(size, bins[victim])
                back = in_bin[open_[of[in_bin]]]
                give = np.concatenate([np.zeros(len(into), np.int64), size[back]])
                target = np.concatenate([into, of[back]])
                at = np.searchsorted(sums, give + capacity - fill[target], side="right") - 1
                gain = np.where(at >= 0, sums[at] - give, 0)
                best = int(gain.argmax())
                if gain[best] <= 0:
                    break
                b, items = int(target[best]), which[at[best]]
                returned = [] if best < len(into) else [int(back[best - len(into)])]
                bins[victim] = [i for i in bins[victim] if i not in items] + returned
                bins[b] = [i for i in bins[b] if i not in returned] + list(items)
                of[list(items)] = b
                of[returned] = victim
                fill[victim] -= gain[best]
                fill[b] += gain[best]
                moved = True
                live -= not bins[victim]
    return [b for b in bins if b]


def _run_of(df: DataFrame, order: str, shard_name: str) -> DataFrame:
    """df with shard_name: runs of about SHARD_PIECES rows that follow each other in the order."""
    top = df.agg(F.max(order)).first()[0]
    step = -(-((top or 0) + 1) // ORDER_STEPS)
    counts = sorted(df.groupBy(F.expr(f"{order} div {step}")).count().collect())  # ORDER_STEPS rows at most
    rows, seen, shard = [], 0, 0
    for at, n in counts:
        if seen and seen + n > SHARD_PIECES:
            seen, shard = 0, shard + 1
        parts = -(-n // SHARD_PIECES)  # over 1 where a step alone is too large, as with a document of thousands of pieces
        rows.append((at, shard, parts))
        seen, shard = (seen + n, shard) if parts == 1 else (0, shard + parts)
    row_, step_, first_, parts_ = fresh(df, "_row", "_step", "_first", "_parts")
    plan = df.sparkSession.createDataFrame(rows, f"{step_} long, {first_} int, {parts_} int")
    # The row number as in _pack_shards, taken before the join.
    dealt = df.withColumn(row_, F.monotonically_increasing_id()).withColumn(step_, F.expr(f"{order} div {step}")).join(F.broadcast(plan), step_)
    return dealt.select(*[F.col(f"`{c}`") for c in df.columns], (F.col(first_) + F.pmod(F.xxhash64(row_), F.col(parts_)).cast("int")).alias(shard_name))


def _pack_shards(df: DataFrame, pieces: int, level: int, capacity: int, order: str | None, open_: str) -> DataFrame:
    """df with sequence_id, offset and open_; rows are dealt into shards of about SHARD_PIECES."""
    shards = max(1, -(-pieces // SHARD_PIECES))
    schema = T.StructType([*df.schema.fields, T.StructField("sequence_id", T.LongType()), T.StructField("offset", T.LongType()), T.StructField(open_, T.IntegerType())])
    (shard_,) = fresh(df, "_shard")

    def run(key, t):
        shard = key[0].as_py()
        t = t.drop_columns([shard_])
        sizes = t.column("length").to_numpy()
        bins = swap_search(best_fit(sizes, capacity), sizes, capacity)
        seq, off, opened = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int32)
        key = None if order is None else (t.column(order).to_numpy() << PIECE_BITS) | t.column("piece").to_numpy()
        for b, items in enumerate(bins):
            if key is not None:
                items = sorted(items, key=key.__getitem__)
            s = sizes[items]
            seq[items] = (level << 58) | (shard << 26) | b if key is None else key[items[0]]
            off[items] = np.cumsum(s) - s
            opened[items] = s.sum() < OPEN_BELOW * capacity
        return t.append_column("sequence_id", pa.array(seq)).append_column("offset", pa.array(off)).append_column(open_, pa.array(opened))

    if order is not None:
        return _run_of(df, order, shard_).groupBy(shard_).applyInArrow(run, schema)
    # The row number of a written table is the same whenever a task runs again; it deals equal rows evenly too.
    shard = F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(shards)).cast("int")
    return df.withColumn(shard_, shard).groupBy(shard_).applyInArrow(run, schema)


def pack_pieces(pieces: DataFrame, capacity: int = CAPACITY, order: str | None = None) -> DataFrame:
    """pieces (with a column length, from 1 to capacity, and any others) with sequence_id and offset.

    Shards of some thousand pieces are packed apart; bins that stay underfull are then packed together with those of
    other shards, twice. Equal rows are packed each; an empty table gives an empty one.

    order: a column that numbers the documents from 0, each with a number of its own. Pieces that follow each other in
    it are then packed together, sequence_id is the place of the sequence's first piece and grows with it, and a
    sequence's pieces stand in the order."""
    left = materialise(pieces.drop("sequence_id", "offset"))
    (open_,) = fresh(left, "_open")
    done, n = [], left.count()
    for level in range(3):
        packed = materialise(_pack_shards(left, n, level, capacity, order, open_))
        more = n > SHARD_PIECES and level < 2
        if more:
            done.append(packed.filter(f"{open_} = 0").drop(open_))
            left = materialise(packed.filter(f"{open_} = 1").drop(open_, "sequence_id", "offset"))
            n = left.count()
            if n:
                continue
        else:
            done.append(packed.drop(open_))
        break
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return out


def op3_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_pieces(tokenized_pieces(table(spark, sf_dir, "documents")))
