"""Document fingerprints from prefix polynomial hashes.

The prefix array of a text, S[i] = sum of c[j] * B**j for j < i (mod p), gives the hash of any span in
O(1), so span equality costs two lookups and the longest common extension of two positions a binary
search. A fingerprint has the length and both hashes of the whole text and a bottom-k sketch of the
hashes of all spans of WINDOW code points; the spans of an edited text are those of the texts it was
put together from and the few across the seam.

Two texts are compared by common spans: the longest common extensions from both ends and from places
where the sketches agree, each found by binary search over span equality.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathlake.llm.common import materialise, release_memory

# fixed values: two primes below 2**31 and a base for each
PRIMES = (2147483647, 2147483629)
BASES = (911382323, 972663749)
MIX = np.uint64(0x9E3779B97F4A7C15)
WINDOW = 16
SKETCH = 64


class Powers:
    """B**i and B**-i mod p, grown as longer texts come."""

    def __init__(self, base: int, prime: int):
        self.base, self.inverse, self.prime = base, pow(base, -1, prime), prime
        self.up = self.down = np.ones(1, np.uint64)

    def grow(self, n: int) -> None:
        p = np.uint64(self.prime)
        while len(self.up) <= n:
            k = len(self.up)
            self.up = np.concatenate([self.up, self.up * np.uint64(pow(self.base, k, self.prime)) % p])
            self.down = np.concatenate([self.down, self.down * np.uint64(pow(self.inverse, k, self.prime)) % p])


POWERS = tuple(Powers(b, p) for b, p in zip(BASES, PRIMES, strict=True))


def codes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def prefix_array(points: np.ndarray, powers: Powers) -> np.ndarray:
    """Length n + 1. The plain sum of n values below 2**31 stays within 64 bits."""
    powers.grow(len(points) + 1)
    p = np.uint64(powers.prime)
    terms = (points.astype(np.uint64) + np.uint64(1)) * powers.up[: len(points)] % p
    return np.concatenate([np.zeros(1, np.uint64), np.cumsum(terms, dtype=np.uint64) % p])


def span_hashes(prefix: np.ndarray, starts: np.ndarray | slice, ends: np.ndarray | slice, powers: Powers) -> np.ndarray:
    p = np.uint64(powers.prime)
    down = powers.down[starts] if isinstance(starts, np.ndarray) else powers.down[: len(prefix)][starts]
    return (prefix[ends] + p - prefix[starts]) % p * down % p


class PrefixHashes:
    """Both prefix arrays of a text."""

    def __init__(self, text: str | np.ndarray):
        self.points = codes(text) if isinstance(text, str) else text
        self.arrays = tuple(prefix_array(self.points, w) for w in POWERS)
        self.size = len(self.points)

    def span(self, start: int, end: int) -> tuple[int, int]:
        return tuple((int(a[end]) - int(a[start])) * int(w.down[start]) % w.prime for a, w in zip(self.arrays, POWERS, strict=True))

    def equal(self, start: int, other: PrefixHashes, other_start: int, length: int) -> bool:
        """Whether two spans are equal, by one modulus and then the other; the spans are shifted to one place by powers of the base."""
        for a, b, w in zip(self.arrays, other.arrays, POWERS, strict=True):
            x, y = int(a[start + length]) - int(a[start]), int(b[other_start + length]) - int(b[other_start])
            if (x * int(w.up[other_start]) - y * int(w.up[start])) % w.prime:
                return False
        return True

    def common_extension(self, start: int, other: PrefixHashes, other_start: int) -> int:
        """Length of the longest common span that begins at the two positions."""
        low, high = 0, min(self.size - start, other.size - other_start)
        while low < high:
            middle = (low + high + 1) // 2
            low, high = (middle, high) if self.equal(start, other, other_start, middle) else (low, middle - 1)
        return low

    def common_extension_back(self, end: int, other: PrefixHashes, other_end: int) -> int:
        """Length of the longest common span that ends before the two positions."""
        low, high = 0, min(end, other_end)
        while low < high:
            middle = (low + high + 1) // 2
            low, high = (middle, high) if self.equal(end - middle, other, other_end - middle, middle) else (low, middle - 1)
        return low

    def windows(self) -> np.ndarray:
        """A mixed 32-bit value for each span of WINDOW code points; a shorter text is one span, an empty one none."""
        n = self.size
        if not n:
            return np.zeros(0, np.uint32)
        w = min(WINDOW, n)
        hashed = span_hashes(self.arrays[0], slice(0, n - w + 1), slice(w, n + 1), POWERS[0])
        return ((hashed + np.uint64(1)) * MIX >> np.uint64(32)).astype(np.uint32)

    def head(self) -> bytes:
        """The length and both hashes of the whole text."""
        return np.array([self.size, *(int(a[-1]) for a in self.arrays)], ">u4").tobytes()


def window_values(points: np.ndarray) -> np.ndarray:
    return PrefixHashes(points).windows()


def sketch(values: np.ndarray, k: int = SKETCH) -> np.ndarray:
    """The k smallest distinct values, sorted."""
    if len(values) > 16 * k:  # few values can be among the smallest; all are looked at if these don't suffice
        few = np.unique(values[values < np.uint32(2**32 * 4 * k // len(values))])
        if len(few) >= k:
            return few[:k]
    return np.unique(values)[:k]


def packed(text: PrefixHashes, values: np.ndarray) -> bytes:
    return text.head() + sketch(values).astype(">u4").tobytes()


def fingerprint(text: str) -> str:
    own = PrefixHashes(text)
    return packed(own, own.windows()).hex()


def resemblance(a: str | bytes, b: str | bytes, k: int = SKETCH) -> float:
    """Estimated resemblance of two texts from their fingerprints alone: that of their spans times the ratio of lengths; 1 for equal ones."""
    if a == b:
        return 1.0
    x, y = (np.frombuffer(bytes.fromhex(s) if isinstance(s, str) else s, ">u4") for s in (a, b))
    sizes, x, y = sorted([int(x[0]), int(y[0])]), x[3:], y[3:]
    if not len(x) or not len(y):
        return 0.0
    both = np.sort(np.concatenate([x, y]))  # what both hold stands there twice
    twice = both[1:][both[1:] == both[:-1]]
    smallest = both[np.concatenate([[True], both[1:] != both[:-1]])][:k]
    return min(0.999, sizes[0] / sizes[1] * float(np.searchsorted(twice, smallest[-1], "right") / len(smallest)))  # other texts may have equal sketches


def common_share(a: Document, b: Document) -> float:
    """Code points of a in common spans with b, over the longer length: from both ends, then around places where the sketches agree."""
    n, m = a.hashes.size, b.hashes.size
    if not n or not m:
        return float(n == m)
    front = a.hashes.common_extension(0, b.hashes, 0)
    back = min(a.hashes.common_extension_back(n, b.hashes, m), n - front, m - front)
    covered = [(0, front), (n - back, n)]
    if front + back < min(n, m):
        for value in np.intersect1d(a.sketch, b.sketch):
            i, j = int(np.argmax(a.values == value)), int(np.argmax(b.values == value))
            if not any(low <= i < high for low, high in covered):
                covered.append((i - a.hashes.common_extension_back(i, b.hashes, j), i + a.hashes.common_extension(i, b.hashes, j)))
    total, at = 0, 0
    for low, high in sorted(covered):
        total += max(0, high - max(low, at))
        at = max(at, high)
    return total / max(n, m)


def likeness(a: Document, b: Document) -> float:
    """1 for equal texts; else the share of common spans, or what the sketches estimate if that is more. Never 1 for different texts."""
    if a.fingerprint == b.fingerprint:
        return 1.0
    return min(0.999, max(common_share(a, b), resemblance(a.fingerprint, b.fingerprint)))


def add_fingerprints(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """All input columns and fingerprint (replaced if there). Null text counts as empty; equal texts get equal fingerprints."""

    @F.pandas_udf("string")
    def one(texts):
        return texts.fillna("").map(fingerprint)

    return docs.withColumn("fingerprint", one(F.col(text_col)))


class Document:
    """A text with its prefix arrays, span values and fingerprint."""

    def __init__(self, doc_id: int | None, text: str, hashes: PrefixHashes | None = None, values: np.ndarray | None = None):
        self.doc_id, self.text = doc_id, text
        self.hashes = hashes or PrefixHashes(text)
        self.values = self.hashes.windows() if values is None else values
        self.sketch = sketch(self.values)
        self.fingerprint = self.hashes.head() + self.sketch.astype(">u4").tobytes()

    def edited(self, after: Document) -> Document:
        """The text whose second half gives way to the head of the next document."""
        n = self.hashes.size
        half = n // 2
        keep, take = n - half, min(half, after.hashes.size)
        hashes = PrefixHashes(np.concatenate([self.hashes.points[:keep], after.hashes.points[:take]]))
        values = None
        if keep >= WINDOW and take >= WINDOW:
            seam = window_values(np.concatenate([self.hashes.points[keep - WINDOW + 1 : keep], after.hashes.points[: WINDOW - 1]]))
            values = np.concatenate([self.values[: keep - WINDOW + 1], seam, after.values[: take - WINDOW + 1]])
        return Document(None, self.text[:keep] + after.text[:take], hashes, values)

    def row(self, after: Document) -> tuple:
        other = self.edited(after)
        digest = hashlib.sha256(other.text.encode("utf-8", "surrogatepass")).digest()
        return self.doc_id, self.hashes.size, digest, self.fingerprint, other.fingerprint, likeness(self, other), likeness(self, after)


NAMES = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
KINDS = [pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.binary(), pa.float64(), pa.float64()]
SCHEMA = "doc_id long, n_chars long, edited_sha256 binary, fingerprint binary, edited_fingerprint binary, near_edited double, near_next double"


def _batch(rows: list[tuple]) -> list[pa.Array]:
    return [pa.array([r[k] for r in rows], kind) for k, kind in enumerate(KINDS)]


def compare_with_edits(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", partitions: int | None = None) -> DataFrame:
    """For each document its fingerprint, that of its edited text and the likeness to that and to the next document.

    Documents are ranged by id and streamed in order; the last of each partition meets the first of
    the next in a join of two rows for each partition. Null text counts as empty, a null id comes
    first, rows of equal id follow each other in the order of their texts. A single document is its own
    next. Texts of any length are compared whole; other columns are ignored; no rows give no rows.
    """
    spark = docs.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    ranged = rows.repartitionByRange(n, "doc_id").sortWithinPartitions("doc_id", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()

        def out(done: list[tuple], kind: str, text: str | None = None) -> pa.RecordBatch:
            more = [pa.array([kind] * len(done), pa.string()), pa.array([part] * len(done), pa.int32()), pa.array([text] * len(done), pa.string())]
            return pa.RecordBatch.from_arrays(_batch(done) + more, names=[*NAMES, "kind", "part", "text"])

        last, done = None, []
        for batch in batches:
            for start in range(0, batch.num_rows, 256):
                for doc_id, text in zip(*(c.to_pylist() for c in batch.slice(start, 256).columns), strict=True):
                    now = Document(doc_id, text)
                    if last is None:
                        yield out([(doc_id, *[None] * 6)], "first", text)
                    else:
                        done.append(last.row(now))
                    last = now
                if done:
                    yield out(done, "row")
                    done = []
        release_memory()
        if last is not None:
            yield out([(last.doc_id, *[None] * 6)], "last", last.text)

    staged = materialise(ranged.mapInArrow(run, SCHEMA + ", kind string, part int, text string"), "fingerprints")
    ends = staged.where("kind <> 'row'")
    parts = sorted(r[0] for r in ends.where("kind = 'last'").select("part").collect())  # a number for each partition
    after = spark.createDataFrame(list(zip(parts, parts[1:] + parts[:1], strict=True)), "part int, after int")
    firsts = ends.where("kind = 'first'").select(F.col("part").alias("after"), F.col("doc_id").alias("next_id"), F.col("text").alias("next_text"))
    pairs = ends.where("kind = 'last'").select("part", "doc_id", "text").join(after, "part").join(firsts, "after")

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                yield pa.RecordBatch.from_arrays(_batch([Document(*row[:2]).row(Document(*row[2:]))]), names=NAMES)

    seams = pairs.select("doc_id", "text", "next_id", "next_text").mapInArrow(meet, SCHEMA)
    out = staged.where("kind = 'row'").select(*NAMES).unionByName(seams)
    return out.withColumns({c: F.lower(F.hex(c)) for c in ("edited_sha256", "fingerprint", "edited_fingerprint")})
