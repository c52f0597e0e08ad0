"""Byte-level BPE over numpy matrices.

Distinct pieces of a chunk of text are sorted into buckets by length and laid out as padded matrices
of byte ids, one row for each piece. In every round each row merges its leftmost pair of lowest rank;
the pair ranks come from an open-addressing hash table in two arrays, and rows that cannot merge any
more leave the matrix. Only the two pairs beside a merge are looked up anew.
"""

from __future__ import annotations

import base64
import heapq
import re
from collections.abc import Iterable, Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame

from pathlake.llm.common import release_memory

NONE = np.int32(2**31 - 1)
EMPTY = np.uint64(2**64 - 1)
MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)
CHUNK_CHARS = 1_000_000  # text handled at once by a worker
CACHE_BYTES = 24_000_000  # a store of remembered strings that has grown beyond this starts anew
ENTRY_BYTES = 150  # of a remembered string besides its characters
UNSAFE = re.compile(r"\s \s|\s \Z")
WIDEST = 2048  # bytes; a longer piece is merged alone with a heap, as its matrix would be quadratic
CELLS = 1_000_000  # of one bucket's matrix


class PairTable:
    """(left id, right id) -> id of the merged token, by linear probing."""

    def __init__(self, tokens: dict[bytes, int]):
        found = {}
        for token, rank in tokens.items():
            for cut in range(1, len(token)):
                a, b = tokens.get(token[:cut]), tokens.get(token[cut:])
                if a is not None and b is not None:
                    found[a << 32 | b] = rank
        self.bits = max(4, (2 * len(found)).bit_length())
        keys, ranks = np.fromiter(found.keys(), np.uint64, len(found)), np.fromiter(found.values(), np.int32, len(found))
        self.keys, self.ranks = np.full(1 << self.bits, EMPTY), np.full(1 << self.bits, NONE, np.int32)
        slot, self.probes = self._slot(keys), 0
        while len(keys):  # of the keys that want a free slot the first gets it; the others go one further
            free = self.keys[slot] == EMPTY
            _, first = np.unique(slot, return_index=True)
            win = np.zeros(len(keys), bool)
            win[first] = True
            win &= free
            self.keys[slot[win]], self.ranks[slot[win]] = keys[win], ranks[win]
            keys, ranks, slot = keys[~win], ranks[~win], (slot[~win] + 1) & ((1 << self.bits) - 1)
            self.probes += 1

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * MULTIPLIER) >> np.uint64(64 - self.bits)).astype(np.int64)

    def lookup(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Ranks of pairs; NONE where there is none or an id is negative (padding)."""
        real = (left >= 0) & (right >= 0)
        keys = left.astype(np.uint64) << np.uint64(32) | right.astype(np.uint32).astype(np.uint64)
        out = np.full(left.shape, NONE, np.int32)
        todo = np.flatnonzero(real)
        keys = keys.ravel()[todo]
        slot, flat = self._slot(keys), out.ravel()
        for _ in range(self.probes):
            held = self.keys[slot]
            hit = held == keys
            flat[todo[hit]] = self.ranks[slot[hit]]
            on = ~hit & (held != EMPTY)
            if not on.any():
                break
            todo, keys, slot = todo[on], keys[on], (slot[on] + 1) & ((1 << self.bits) - 1)
        return flat.reshape(left.shape)


class Store(dict):
    """Numbers strings as they come and holds the ids of each; `new` lists those without ids so far."""

    def __init__(self):
        self.new: list[str] = []
        self.chars = 0
        self.ids, self.offsets = np.zeros(0, np.int32), np.zeros(1, np.int64)

    def __missing__(self, key: str) -> int:
        self[key] = k = len(self)
        self.new.append(key)
        self.chars += len(key)
        return k

    def bytes(self) -> int:
        return ENTRY_BYTES * len(self) + 2 * self.chars + 4 * len(self.ids)

    def indexes(self, keys: Iterable[str]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, keys), np.int64)

    def add(self, ids: list[np.ndarray]) -> None:
        self.add_flat(np.concatenate([np.zeros(0, np.int32), *ids]), np.cumsum([0, *map(len, ids)]))

    def add_flat(self, ids: np.ndarray, offsets: np.ndarray) -> None:
        self.offsets = np.concatenate([self.offsets, len(self.ids) + offsets[1:]])
        self.ids, self.new = np.concatenate([self.ids, ids]), []

    def gather(self, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return spans(self.ids, self.offsets[which], self.offsets[which + 1] - self.offsets[which])


def spans(values: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The values of the spans one after the other, and the offsets of the spans in them."""
    ends = np.concatenate([[0], np.cumsum(sizes)])
    return values[np.arange(ends[-1]) + np.repeat(starts - ends[:-1], sizes)], ends


class Tokenizer:
    """A byte-level BPE vocabulary, its pair table and a bounded cache of encoded pieces."""

    def __init__(self, path: str, pattern: str):
        with open(path, "rb") as f:
            self.tokens = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        self.pattern, self.pairs = regex.compile(pattern), PairTable(self.tokens)
        self.byte_ids = np.array([self.tokens[bytes([b])] for b in range(256)], np.int32)
        size = max(self.tokens.values()) + 1
        lengths = np.zeros(size, np.int64)
        for token, rank in self.tokens.items():
            lengths[rank] = len(token)
        self.starts, self.lengths = np.concatenate([[0], np.cumsum(lengths)]), lengths
        self.bytes = np.frombuffer(b"".join(t for t, _ in sorted(self.tokens.items(), key=lambda x: x[1])), np.uint8)
        self.forget()

    def forget(self) -> None:
        self.pieces, self.segments = Store(), Store()

    def _bucket(self, pieces: list[bytes]) -> list[np.ndarray]:
        """Merges one bucket: pieces of similar length as rows of one padded matrix."""
        width = max(map(len, pieces))
        flat = self.byte_ids[np.frombuffer(b"".join(pieces), np.uint8)]
        size = np.fromiter(map(len, pieces), np.int64, len(pieces))
        grid = np.full((len(pieces), width), -1, np.int32)
        grid[np.arange(width) < size[:, None]] = flat
        rows, out = np.arange(len(pieces)), [None] * len(pieces)
        rank = self.pairs.lookup(grid[:, :-1], grid[:, 1:]) if width > 1 else np.full((len(pieces), 0), NONE, np.int32)
        while len(rows):
            best = rank.argmin(axis=1) if rank.shape[1] else np.zeros(len(rows), np.int64)
            value = rank[np.arange(len(rows)), best] if rank.shape[1] else np.full(len(rows), NONE)
            done = value == NONE
            for k in np.flatnonzero(done):
                out[rows[k]] = grid[k, : size[k]]
            on = ~done
            if not on.any():
                break
            rows, grid, rank, best, value, size = rows[on], grid[on], rank[on], best[on], value[on], size[on] - 1
            # compaction: the right half of the merged pair goes, what follows moves up
            width = grid.shape[1]
            column = np.arange(width - 1)
            source = column + (column > best[:, None])
            grid = np.take_along_axis(grid, source, 1)
            at = np.arange(len(rows))
            grid[at, best] = value
            if width > 2:
                column = np.arange(width - 2)
                rank = np.take_along_axis(rank, column + (column > best[:, None]), 1)
                right = best < width - 2
                rank[at[right], best[right]] = self.pairs.lookup(grid[at[right], best[right]], grid[at[right], best[right] + 1])
                left = best > 0
                rank[at[left], best[left] - 1] = self.pairs.lookup(grid[at[left], best[left] - 1], grid[at[left], best[left]])
                longest = int(size.max())
                grid, rank = grid[:, :longest], rank[:, : longest - 1]
            else:
                rank = rank[:, :0]
        return out

    def _alone(self, piece: bytes) -> np.ndarray:
        """A very long piece: the same merges by a heap over linked positions."""
        ids = self.byte_ids[np.frombuffer(piece, np.uint8)]
        first = self.pairs.lookup(ids[:-1], ids[1:])
        heap = [(int(r), i) for i, r in enumerate(first) if r != NONE]
        heapq.heapify(heap)
        n, ids = len(ids), ids.tolist()
        after, before, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        pair = first.tolist() + [int(NONE)]

        def refresh(i: int) -> None:
            j = after[i]
            pair[i] = int(NONE)
            if j < n:
                pair[i] = int(self.pairs.lookup(np.array([ids[i]], np.int32), np.array([ids[j]], np.int32))[0])
                if pair[i] != NONE:
                    heapq.heappush(heap, (pair[i], i))

        while heap:
            r, i = heapq.heappop(heap)
            if not alive[i] or pair[i] != r:
                continue
            j = after[i]
            alive[j], ids[i], after[i] = False, r, after[j]
            if after[j] < n:
                before[after[j]] = i
            refresh(i)
            if before[i] >= 0:
                refresh(before[i])
        return np.array([x for x, on in zip(ids, alive, strict=True) if on], np.int32)

    def merge(self, pieces: list[bytes]) -> list[np.ndarray]:
        """Token ids of each piece."""
        out: list[np.ndarray | None] = [None] * len(pieces)
        order = sorted(range(len(pieces)), key=lambda i: len(pieces[i]))
        while order:
            k, short = 0, len(pieces[order[0]])
            if short > WIDEST:
                for i in order:
                    out[i] = self._alone(pieces[i])
                break
            limit = min(WIDEST, max(4, short * 5 // 4))
            while k < len(order) and k * limit < CELLS and len(pieces[order[k]]) <= limit:
                k += 1
            for i, ids in zip(order[:k], self._bucket([pieces[i] for i in order[:k]]), strict=True):
                out[i] = ids
            order = order[k:]
        return out

    @staticmethod
    def _segments(text: str) -> list[str]:
        """Keys of the parts of a text that can be encoded apart: what stands between single spaces.

        A part but the first has its space before it; the first, which has none, is marked by one at its end.
        """
        own = text.split(" ")
        own[0] += " "
        return own

    def _pieces(self, texts: Iterable[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, offsets) of texts that are cut by the pattern as a whole."""
        own = [self.pattern.findall(t) for t in texts]
        counts = np.fromiter(map(len, own), np.int64, len(own))
        which = self.pieces.indexes(p for pieces in own for p in pieces)
        if self.pieces.new:
            self.pieces.add(self.merge([p.encode() for p in self.pieces.new]))
        ids, ends = self.pieces.gather(which)
        return ids, ends[np.concatenate([[0], np.cumsum(counts)])]

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, offsets): text k has ids[offsets[k]:offsets[k + 1]].

        A text with white space on both sides of a space can't be cut there; it is no key of the store.
        """
        if self.segments.bytes() > CACHE_BYTES or self.pieces.bytes() > CACHE_BYTES:
            self.forget()
        whole = np.array([UNSAFE.search(t) is not None for t in texts], bool)
        own = [self._segments(t) for t, w in zip(texts, whole, strict=True) if not w]
        counts = np.fromiter(map(len, own), np.int64, len(own))
        which = self.segments.indexes(chain.from_iterable(own))
        del own
        if self.segments.new:
            self.segments.add_flat(*self._pieces(k[:-1] if k.endswith(" ") else " " + k for k in self.segments.new))
        ids, ends = self.segments.gather(which)
        ends = ends[np.concatenate([[0], np.cumsum(counts)])]
        if not whole.any():
            return ids, ends
        more, more_ends = self._pieces(t for t, w in zip(texts, whole, strict=True) if w)
        place = np.empty(len(texts), np.int64)
        place[np.flatnonzero(~whole)], place[np.flatnonzero(whole)] = np.arange(len(counts)), len(counts) + np.arange(whole.sum())
        starts, stops = np.concatenate([ends[:-1], len(ids) + more_ends[:-1]]), np.concatenate([ends[1:], len(ids) + more_ends[1:]])
        return spans(np.concatenate([ids, more]), starts[place], (stops - starts)[place])

    def decode(self, ids: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(bytes of all texts, offsets)."""
        raw, ends = spans(self.bytes, self.starts[ids], self.lengths[ids])
        return raw, ends[offsets]


_loaded: dict[tuple[str, str], Tokenizer] = {}


def tokenizer(path: str, pattern: str) -> Tokenizer:
    """One for each worker process and vocabulary."""
    if (path, pattern) not in _loaded:
        _loaded[path, pattern] = Tokenizer(path, pattern)
    return _loaded[path, pattern]


def _chunks(batch: pa.RecordBatch, column: int) -> Iterator[pa.RecordBatch]:
    """Slices of a batch of about CHUNK_CHARS bytes of text, one row at least."""
    start, held = 0, 0
    for i, n in enumerate(pc.binary_length(batch.column(column)).to_pylist()):
        if i > start and held + (n or 0) > CHUNK_CHARS:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += n or 0
    if start < batch.num_rows:
        yield batch.slice(start)


def encode(docs: DataFrame, path: str, pattern: str, text_col: str = "text", round_trip: bool = False) -> DataFrame:
    """All input columns and ids, the token ids of each whole text; round_trip adds decoded, the bytes the ids stand for.

    Ids equal those of the public library for such vocabularies, without special tokens. Null text
    counts as empty and has no ids. Input columns named ids or decoded are replaced; an id column isn't
    needed, so null and repeated ids make no difference. Repeated rows stay. An empty table gives an empty result.
    """
    docs = docs.drop("ids", "decoded")
    position = docs.columns.index(text_col)
    added = [pa.field("ids", pa.list_(pa.int32()))] + [pa.field("decoded", pa.binary())] * round_trip

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = tokenizer(path, pattern)
        for batch in batches:
            for part in _chunks(batch, position):
                ids, offsets = own.encode([t or "" for t in part.column(position).to_pylist()])
                columns = [pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(ids))]
                if round_trip:
                    raw, ends = own.decode(ids, offsets)
                    columns.append(pa.Array.from_buffers(pa.binary(), len(ends) - 1, [None, pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(raw)]))
                yield pa.RecordBatch.from_arrays([*part.columns, *columns], names=[*part.schema.names, *(f.name for f in added)])
        release_memory()

    extra = ", ids array<int>" + ", decoded binary" * round_trip
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields) + extra
    return docs.mapInArrow(run, schema)


def decode(encoded: DataFrame, path: str, pattern: str, ids_col: str = "ids") -> DataFrame:
    """All input columns and decoded, the bytes of each row's token ids. Null ids decode to no bytes."""
    encoded = encoded.drop("decoded")
    position = encoded.columns.index(ids_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = tokenizer(path, pattern)
        for batch in batches:
            lists = [np.asarray(x or [], np.int64) for x in batch.column(position).to_pylist()]
            offsets = np.concatenate([[0], np.cumsum([len(x) for x in lists], dtype=np.int64)])
            raw, ends = own.decode(np.concatenate([np.zeros(0, np.int64), *lists]), offsets)
            column = pa.array([raw[a:b].tobytes() for a, b in zip(ends[:-1], ends[1:], strict=True)], pa.binary())
            yield pa.RecordBatch.from_arrays([*batch.columns, column], names=[*batch.schema.names, "decoded"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in encoded.schema.fields) + ", decoded binary"
    return encoded.mapInArrow(run, schema)
