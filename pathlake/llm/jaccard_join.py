"""Near duplicates by an exact n-gram Jaccard join with grouped prefixes.

A document is the set of its distinct word n-grams, each a 48-bit hash. The join runs in these steps:

1. Documents with the same set form a class; from here on a class stands for its copies.
2. Tokens are counted over classes. Pieces of documents send their tokens, packed and sorted, to
   buckets by hash; a bucket replies to each piece which of its tokens other classes hold too. Tokens
   that are common already within one piece are known to be shared and skip the buckets, so that no
   bucket receives a token of a large part of all documents.
3. In the global order (rare tokens first) two sets with Jaccard >= t share a token of their prefixes
   of n - ceil(t n) + 1 tokens. Tokens of one class only come first, so a class with that many of them
   has no partner and drops out; the others keep their shared tokens, which are all that overlaps need.
4. Classes with identical prefix and size form a group. Groups that share a prefix token and pass the
   filters of length, position and marks (parities of the shared tokens by their low bits) are paired
   with one group of the token's list (a star), the members of a group with its first, and verified.
5. Components are formed. From here on a list has one row for each group and component. Rows outside the
   largest component of a list meet some members of it. All pairs of rows of a list that still lie in
   different components are then expanded to their members, filtered and verified too, so no link
   between components is lost; pairs inside one are never needed.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathlake.llm.common import materialise, release_memory
from pathlake.llm.components import components

TOKEN_BITS = 48
PIECE_BYTES = 4_000_000  # text of a piece, the unit that is sent and replied to
CHUNK_BYTES = 1_000_000  # text of which a worker holds hashes of every byte at once
COMMON = 24  # classes of one piece that make a token common
MAX_COMMON = 100_000  # tokens that are treated as common, the most frequent first: a bounded broadcast
BUCKET_TOKENS = 1_000_000
HUBS = (8, 64)  # members of a list's largest component that the others meet, turn by turn
MARKS = 4  # longs of a signature: bit k is the parity of the shared tokens that fall on it

SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
BASE = 0x9E3779B97F4A7C15
STEPS = np.array([0xBF58476D1CE4E5B9, 0x94D049BB133111EB, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3], np.uint64)


def mixed(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """A bijective finish of 64-bit values."""
    x = x + np.uint64(seed)
    x = (x ^ (x >> np.uint64(30))) * STEPS[0]
    x = (x ^ (x >> np.uint64(27))) * STEPS[1]
    return x ^ (x >> np.uint64(31))


BYTES = mixed(np.arange(1, 257, dtype=np.uint64))
_powers: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _grown(n: int) -> list[np.ndarray]:
    """BASE**i and BASE**-i modulo 2**64; an odd base has an inverse."""
    for k, base in enumerate((BASE, pow(BASE, -1, 1 << 64))):
        while len(_powers[k]) <= n:
            own = _powers[k]
            _powers[k] = np.concatenate([own, own * np.uint64(pow(base, len(own), 1 << 64))])
    return _powers


def shingles(texts: list[str], n_words: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(document number, token) of the distinct shingles of each text, sorted by both.

    A-Z are lower-cased; words are runs of [^\\x20\\x09-\\x0D]. A text with fewer words than a shingle has
    the whole sequence as its only one; a text without words has none.
    """
    raw, parts, begin, held = [t.encode("utf-8", "surrogatepass").lower() for t in texts], [], 0, 0
    for k, r in enumerate(raw):
        if k > begin and held + len(r) > CHUNK_BYTES:
            parts.append((begin, _chunk_shingles(raw[begin:k], n_words)))
            begin, held = k, 0
        held += len(r)
    parts.append((begin, _chunk_shingles(raw[begin:], n_words)))
    return np.concatenate([first + owner for first, (owner, _) in parts]), np.concatenate([token for _, (_, token) in parts])


def _chunk_shingles(raw: list[bytes], n_words: int) -> tuple[np.ndarray, np.ndarray]:
    data = np.frombuffer(b"\n".join([*raw, b""]), np.uint8)
    starts = np.concatenate([[0], np.cumsum([len(r) + 1 for r in raw])])[:-1]
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    up, down = _grown(len(data) + 1)
    prefix = np.concatenate([np.zeros(1, np.uint64), np.cumsum(BYTES[data] * up[: len(data)], dtype=np.uint64)])
    word = ~SPACE[data]
    edge = np.flatnonzero(np.diff(np.concatenate([[False], word, [False]]).astype(np.int8)))
    begin, end = edge[::2], edge[1::2]
    words = mixed((prefix[end] - prefix[begin]) * down[begin])
    doc = np.searchsorted(starts, begin, "right") - 1
    counts = np.bincount(doc, minlength=len(raw))
    first = np.concatenate([[0], np.cumsum(counts)])
    full = np.flatnonzero(doc[n_words - 1 :] == doc[: len(doc) - n_words + 1]) if len(doc) >= n_words else np.zeros(0, np.int64)
    value = np.zeros(len(full), np.uint64)
    for k in range(n_words):
        value = mixed(value * STEPS[2] + words[full + k])
    short = [(d, words[first[d] : first[d + 1]]) for d in np.flatnonzero((counts > 0) & (counts < n_words))]
    few = np.zeros(len(short), np.uint64)
    for i, (_, own) in enumerate(short):
        for w in own:
            few[i : i + 1] = mixed(few[i : i + 1] * STEPS[3] + w)
    owner = np.concatenate([doc[full], np.array([d for d, _ in short], np.int64)])
    token = np.concatenate([value, few]) >> np.uint64(64 - TOKEN_BITS)
    order = np.lexsort((token, owner))
    owner, token = owner[order], token[order]
    fresh = np.ones(len(owner), bool)
    fresh[1:] = (owner[1:] != owner[:-1]) | (token[1:] != token[:-1])
    return owner[fresh], token[fresh]


def digests(owner: np.ndarray, token: np.ndarray, n: int) -> np.ndarray:
    """(n, 2) sums of mixed tokens: equal for equal sets."""
    out = np.zeros((n, 2), np.uint64)
    if len(owner):
        at = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
        for k in (0, 1):
            out[owner[at], k] = np.add.reduceat(mixed(token, int(STEPS[4 + k])), at)
    return out


def _pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list, list[str]]]:
    """(rows, texts) of about PIECE_BYTES of text, across batches; a row has the columns before the text, the last one."""
    ids, texts, held = [], [], 0
    for batch in batches:
        for start in range(0, batch.num_rows, 256):
            part = batch.slice(start, 256)
            for *i, t in zip(*(c.to_pylist() for c in part.columns), strict=True):
                ids.append(i)
                texts.append(t or "")
                held += len(texts[-1])
                if held >= PIECE_BYTES or len(ids) >= 60_000:
                    yield ids, texts
                    ids, texts, held = [], [], 0
    if ids:
        yield ids, texts


def _class_ids(sums: np.ndarray) -> list[bytes]:
    raw = sums.astype(">u8").tobytes()
    return [raw[k : k + 16] for k in range(0, len(raw), 16)]


def document_classes(docs: DataFrame, id_col: str, text_col: str, n_words: int, row_key: Column | None = None) -> tuple[DataFrame, DataFrame]:
    """(doc_id, row_key, n_shingles, class) of each row, and (token, n): tokens that n >= COMMON classes of one piece hold. One pass over the texts."""

    def run(batches):
        for ids, texts in _pieces(batches):
            owner, token = shingles(texts, n_words)
            n, sums = np.bincount(owner, minlength=len(ids)), digests(owner, token, len(ids))
            _, first = np.unique(sums[:, 0], return_index=True)
            keep = np.zeros(len(ids), bool)
            keep[first] = True
            found, counts = np.unique(token[keep[owner]], return_counts=True)
            on = counts >= COMMON
            none = lambda k, kind: pa.nulls(k, kind)
            own = [pa.array([i[k] for i in ids], pa.int64()) for k in (0, 1)]
            yield pa.RecordBatch.from_arrays([*own, pa.array(n, pa.int64()), pa.array(_class_ids(sums), pa.binary()), none(len(ids), pa.int64())], names=PASS_NAMES)
            if on.any():
                k = int(on.sum())
                yield pa.RecordBatch.from_arrays([none(k, pa.int64()), none(k, pa.int64()), pa.array(counts[on], pa.int64()), none(k, pa.binary()), pa.array(found[on].astype(np.int64))], names=PASS_NAMES)
        release_memory()

    key = F.lit(None).cast("long") if row_key is None else row_key
    rows = docs.select(F.col(id_col).cast("long"), key, text_col).mapInArrow(run, "doc_id long, row_key long, n_shingles long, class binary, token long")
    rows = materialise(rows, "classes")
    return rows.where("token is null").drop("token"), rows.where("token is not null").select("token", F.col("n_shingles").alias("n"))


def common_tokens(counted: DataFrame) -> np.ndarray:
    """The MAX_COMMON most frequent tokens at most, sorted: only the order of tokens depends on them, no result."""
    rows = counted.groupBy("token").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "token").limit(MAX_COMMON).select("token").toArrow()
    return np.sort(rows.column(0).to_numpy().astype(np.uint64))


def _planes(values: np.ndarray, width: int) -> bytes:
    """The low bytes of unsigned values, byte by byte, so that planes of zeros compress."""
    return values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T.tobytes()


def _unplaned(raw: bytes, width: int) -> np.ndarray:
    n = len(raw) // width
    out = np.zeros((n, 8), np.uint8)
    out[:, :width] = np.frombuffer(raw, np.uint8).reshape(width, n).T
    return out.reshape(-1).view("<u8").astype(np.uint64)


PASS_NAMES = ["doc_id", "row_key", "n_shingles", "class", "token"]
ROWS = "part int, piece long, kind int, owners binary, tokens binary, extra binary"
ROW_NAMES = [x.split()[0] for x in ROWS.split(", ")]
ROW_KINDS = [pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.binary()]


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, kind in enumerate(ROW_KINDS)], names=ROW_NAMES)


def _send(common: np.ndarray, buckets: int, n_words: int):
    """Pieces -> one row for each bucket (kind 0: owners, token steps, the owners' first digests) and one row of the piece's own (kind 1)."""
    span = -(-(1 << TOKEN_BITS) // buckets)

    def run(batches):
        part = TaskContext.get().partitionId()
        for k, (ids, texts) in enumerate(_pieces(batches)):
            owner, token = shingles(texts, n_words)
            sums, piece = digests(owner, token, len(ids)), part << 24 | k
            _, first = np.unique(sums[:, 0], return_index=True)  # copies within the piece are sent once
            number = np.full(len(ids), -1)
            number[np.sort(first)] = np.arange(len(first))
            sizes = np.bincount(owner, minlength=len(ids))[number >= 0]
            sums, on = sums[number >= 0], number[owner] >= 0
            owner, token = number[owner[on]], token[on]
            where = np.searchsorted(common, token)
            known = (where < len(common)) & (common[np.minimum(where, len(common) - 1)] == token) if len(common) else np.zeros(len(token), bool)
            table = sums.astype("<u8").tobytes() + sizes.astype("<u8").tobytes()
            rows = [(int(mixed(np.array([piece], np.uint64))[0] % np.uint64(buckets)), piece, 1, _planes(owner[known].astype(np.uint64), 2), _planes(where[known].astype(np.uint64), 3), table)]
            owner, token = owner[~known], token[~known]
            order = np.argsort(token, kind="stable")
            owner, token = owner[order].astype(np.uint64), token[order]
            cuts = np.searchsorted(token, np.arange(buckets + 1, dtype=np.uint64) * np.uint64(span))
            for b in range(buckets):
                own = token[cuts[b] : cuts[b + 1]]
                if len(own):
                    there, short = np.unique(owner[cuts[b] : cuts[b + 1]], return_inverse=True)
                    steps = np.diff(own, prepend=np.uint64(b * span))
                    extra = _planes(there, 2) + sums[there.astype(np.int64), 0].astype("<u8").tobytes()
                    rows.append((b, piece, 0, _planes(short.astype(np.uint64), 2), _planes(steps, 6), extra))
            yield _rows(rows)
        release_memory()

    return run


def _reply(key: tuple, table: pa.Table) -> pa.Table:
    """A bucket: of each token that two or more classes hold, its class of frequency goes back to the pieces (kind 2)."""
    names = {n: table.column(n).to_pylist() for n in ROW_NAMES}
    out = [tuple(names[n][k] for n in ROW_NAMES) for k in range(table.num_rows) if names["kind"][k] == 1]
    rows = sorted((k for k in range(table.num_rows) if names["kind"][k] == 0), key=lambda k: names["piece"][k])
    tokens, owners, marks, source = [], [], [], []
    for i, k in enumerate(rows):
        extra = names["extra"][k]
        n = len(extra) // 10
        there, sums = _unplaned(extra[: 2 * n], 2), np.frombuffer(extra[2 * n :], "<u8")
        short = _unplaned(names["owners"][k], 2).astype(np.int64)
        steps = _unplaned(names["tokens"][k], 6)
        tokens.append(np.cumsum(steps, dtype=np.uint64) + np.uint64(0))
        owners.append(there[short])
        marks.append(sums[short])
        source.append(np.full(len(short), i))
    if rows:
        token, owner, mark, piece = map(np.concatenate, (tokens, owners, marks, source))
        order = np.lexsort((piece, mark, token))
        token, owner, mark, piece = token[order], owner[order], mark[order], piece[order]
        fresh = np.ones(len(token), bool)  # of copies in several pieces the first piece speaks
        fresh[1:] = (token[1:] != token[:-1]) | (mark[1:] != mark[:-1])
        token, owner, piece = token[fresh], owner[fresh], piece[fresh]
        at = np.flatnonzero(np.concatenate([[True], token[1:] != token[:-1]]))
        n = np.diff(np.append(at, len(token)))
        level = np.minimum(250, 8 * np.log2(n)).astype(np.uint64)
        shared, level = np.repeat(n > 1, n), np.repeat(level, n)
        token, owner, piece, level = token[shared], owner[shared], piece[shared], level[shared]
        order = np.argsort(piece, kind="stable")
        token, owner, piece, level = token[order], owner[order], piece[order], level[order]
        cuts = np.searchsorted(piece, np.arange(len(rows) + 1))
        for i, k in enumerate(rows):
            own = slice(cuts[i], cuts[i + 1])
            if cuts[i] < cuts[i + 1]:
                out.append((names["part"][k], names["piece"][k], 2, _planes(owner[own], 2), _planes(token[own], 6), _planes(level[own], 1)))
    return pa.Table.from_batches([_rows(out)])


SETS = "class binary, n long, skipped long, prefix array<long>, tokens array<long>, marks array<long>"


def signatures(token: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    """(len(cuts) - 1, MARKS): parities of the tokens of each stretch by their low bits."""
    bit = token % np.uint64(64 * MARKS)
    out = np.zeros((len(cuts) - 1, MARKS), np.uint64)
    for k in range(MARKS):
        own = np.where(bit >> np.uint64(6) == k, np.uint64(1) << (bit & np.uint64(63)), np.uint64(0))
        summed = np.concatenate([np.zeros(1, np.uint64), np.bitwise_xor.accumulate(own)]) if len(own) else np.zeros(1, np.uint64)
        out[:, k] = summed[cuts[1:]] ^ summed[cuts[:-1]]
    return out.view(np.int64)


def _gather(common: np.ndarray, percent: int):
    """A piece: the shared tokens of each class in the global order, unless its own tokens fill the prefix."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        names = {n: table.column(n).to_pylist() for n in ROW_NAMES}
        owners, tokens, levels, sums, sizes = [], [], [], np.zeros((0, 2), np.uint64), np.zeros(0, np.int64)
        for k in range(table.num_rows):
            owners.append(_unplaned(names["owners"][k], 2).astype(np.int64))
            if names["kind"][k] == 1:
                raw = np.frombuffer(names["extra"][k], "<u8")
                n = len(raw) // 3
                sums, sizes = raw[: 2 * n].reshape(n, 2), raw[2 * n :].astype(np.int64)
                tokens.append(common[_unplaned(names["tokens"][k], 3).astype(np.int64)] if len(common) else np.zeros(0, np.uint64))
                levels.append(np.full(len(owners[-1]), 255, np.int64))
            else:
                tokens.append(_unplaned(names["tokens"][k], 6))
                levels.append(_unplaned(names["extra"][k], 1).astype(np.int64))
        owner, token, level = map(np.concatenate, (owners, tokens, levels))
        order = np.lexsort((token, level, owner))
        owner, token = owner[order], token[order].astype(np.int64)
        cuts = np.searchsorted(owner, np.arange(len(sizes) + 1))
        skipped = sizes - np.diff(cuts)
        prefix = sizes - -(-percent * sizes // 100) + 1
        on = np.flatnonzero((skipped < prefix) & (sizes > 0))
        ids, marks = _class_ids(sums[on]), signatures(token.astype(np.uint64), cuts)
        columns = [
            pa.array(ids, pa.binary()),
            pa.array(sizes[on], pa.int64()),
            pa.array(skipped[on], pa.int64()),
            pa.array([token[cuts[d] : cuts[d] + prefix[d] - skipped[d]] for d in on], pa.list_(pa.int64())),
            pa.array([token[cuts[d] : cuts[d + 1]] for d in on], pa.list_(pa.int64())),
            pa.array(list(marks[on]), pa.list_(pa.int64())),
        ]
        return pa.Table.from_arrays(columns, names=["class", "n", "skipped", "prefix", "tokens", "marks"])

    return run


def candidate_sets(docs: DataFrame, common: np.ndarray, n_tokens: int, text_col: str, n_words: int, percent: int) -> DataFrame:
    """(class, n, skipped, prefix, tokens, marks) of the classes that may have a partner."""
    spark = docs.sparkSession
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-n_tokens // BUCKET_TOKENS))
    sent = docs.select(text_col).mapInArrow(_send(common, buckets, n_words), ROWS)
    replies = sent.groupBy("part").applyInArrow(_reply, ROWS)
    sets = replies.groupBy("piece").applyInArrow(_gather(common, percent), SETS)
    # only the first piece of a class gets its replies; other pieces with copies may send a row that lacks rare shared tokens
    whole = sets.groupBy("class").agg(F.min_by(F.struct("n", "skipped", "prefix", "tokens", "marks"), "skipped").alias("own"))
    return materialise(whole.select("class", "own.*"), "sets")


def _similar(overlap: Column, n1: Column, n2: Column, percent: int) -> Column:
    return 100 * overlap >= percent * (n1 + n2 - overlap)


def _may_link(l: str, r: str, percent: int) -> Column:
    """Filters of pairs of a list: what the sets can still share from the common token on, and what their marks let them share.

    Tokens of one class only are in no other set. Of the others, at least as many as marks differ are in
    just one of the two sets. A row for several classes has no marks of its own and passes the second filter.
    """
    n1, n2, p1, p2, s1, s2 = (F.col(f"{s}.{c}") for c in ("n", "pos", "shared") for s in (l, r))
    differ = sum((F.bit_count(F.col(f"{l}.m{k}").bitwiseXOR(F.col(f"{r}.m{k}"))) for k in range(MARKS)), F.lit(0))
    most = F.when(F.col(f"{l}.one") & F.col(f"{r}.one"), F.floor((s1 + s2 - differ) / 2)).otherwise(F.least(s1, s2))
    return _similar(F.least(n1 - p1, n2 - p2), n1, n2, percent) & _similar(most, n1, n2, percent)


def verify(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The rows of (a, b) whose sets are similar. Overlaps are taken of shared tokens only, as others are in one class."""
    left = sets.select(F.col("class").alias("a"), F.col("n").alias("na"), F.col("tokens").alias("ta"))
    right = sets.select(F.col("class").alias("b"), F.col("n").alias("nb"), F.col("tokens").alias("tb"))
    both = pairs.join(left, "a").join(right, "b")
    return both.where(_similar(F.size(F.array_intersect("ta", "tb")), F.col("na"), F.col("nb"), percent)).select("a", "b")


MARK_NAMES = [f"m{k}" for k in range(MARKS)]


def _ordered(x: str, y: str) -> list[Column]:
    return [F.least(x, y).alias("a"), F.greatest(x, y).alias("b")]


def link_classes(sets: DataFrame, percent: int) -> DataFrame:
    """(a, b): enough links between classes to connect all that similar pairs connect."""
    prefix = [F.col("n"), F.xxhash64("prefix").alias("h"), F.size("prefix").alias("k")]
    heads = materialise(sets.groupBy(*prefix).agg(F.min("class").alias("head")), "heads")
    keyed = sets.select("class", "skipped", "prefix", *prefix, (F.col("n") - F.col("skipped")).alias("shared"), *[F.get("marks", F.lit(k)).alias(m) for k, m in enumerate(MARK_NAMES)])
    # bands of size: similar sets are in the same or in neighbouring ones
    band = F.floor(F.log(F.col("n").cast("double")) / float(np.log(100 / percent)) + 1e-9).alias("band")
    own = F.when(F.col("class") == F.col("head"), F.col("prefix"))  # a group's prefix is kept once
    members = materialise(keyed.join(heads, ["n", "h", "k"]).select("class", "head", "n", "skipped", "shared", band, *MARK_NAMES, own.alias("prefix")), "members")
    entries = members.select("head", "n", "shared", "band", *MARK_NAMES, "skipped", F.posexplode("prefix").alias("at", "token"))
    entries = materialise(entries.select("token", "head", "n", "shared", "band", *MARK_NAMES, (F.col("skipped") + F.col("at")).alias("pos"), F.lit(True).alias("one")), "entries")
    members = members.drop("prefix", "skipped", "band")

    # every group meets the smallest one of its lists and bands; the members of a group meet its head
    hubs = entries.groupBy("token", "band").agg(F.min(F.struct("n", "head", "pos", "shared", "one", *MARK_NAMES)).alias("hub"), F.count(F.lit(1)).alias("size"))
    hubs = materialise(hubs.select("token", F.col("band").alias("own_band"), "hub.*", "size"), "hubs")
    near = hubs.withColumn("band", F.explode(F.array("own_band", F.col("own_band") + 1))).where("size > 1 or band > own_band")
    met = entries.alias("x").join(near.alias("h"), ["token", "band"]).where(F.col("x.head") != F.col("h.head")).where(_may_link("x", "h", percent))
    inside = members.where("class <> head").select(*_ordered("class", "head"))
    tested = materialise(met.select(*_ordered("x.head", "h.head")).unionByName(inside).distinct(), "pairs")
    links = materialise(verify(tested, sets, percent), "links")

    # components outside a list's largest one meet a few members of it, drawn anew each time; most of a large group of near copies is joined so
    for turn, n_hubs in enumerate(HUBS):
        apart, _ = _apart(entries, members, links, 2)
        drawn = apart.where("label = main").withColumn("draw", F.xxhash64(F.lit(turn), "class"))
        drawn = drawn.groupBy("token", F.pmod(F.shiftrightunsigned("draw", 7), F.lit(n_hubs)).alias("slot"))
        drawn = drawn.agg(F.min(F.struct("draw", "class", "n", "pos", "shared", "one", *MARK_NAMES)).alias("hub")).select("token", "hub.*")
        met = apart.where("label <> main").alias("x").join(drawn.alias("h"), "token").where(_may_link("x", "h", percent))
        fresh = materialise(met.select(*_ordered("x.class", "h.class")).distinct().join(tested, ["a", "b"], "left_anti"), "pairs")
        tested = tested.unionByName(fresh)
        links = links.unionByName(materialise(verify(fresh, sets, percent), "links"))

    # what is left is tested in full: all pairs of groups of a list in different components, one of them outside the largest
    apart, labelled = _apart(entries, members, links, None)
    few, all_of = apart.where("label <> main").alias("x"), apart.alias("y")
    other = (F.col("x.label") != F.col("y.label")) & ((F.col("y.label") == F.col("y.main")) | (F.col("x.class") < F.col("y.class")))
    rest = few.join(all_of, (F.col("x.token") == F.col("y.token")) & other & _may_link("x", "y", percent))
    rest = materialise(rest.select(*(F.col(f"{s}.{c}").alias(f"{s}{c}") for s in "xy" for c in ("head", "label"))).distinct(), "rest")
    for s in "xy":  # groups expand to their members in the component at hand
        side = labelled.select(F.col("head").alias(f"{s}head"), F.col("label").alias(f"{s}label"), F.struct("class", "n", "shared", *MARK_NAMES, F.lit(0).alias("pos"), F.lit(True).alias("one")).alias(s))
        rest = rest.join(side, [f"{s}head", f"{s}label"])
    rest = rest.where(_may_link("x", "y", percent)).select(*_ordered("x.class", "y.class")).distinct().join(tested, ["a", "b"], "left_anti")
    return links.unionByName(materialise(verify(materialise(rest, "rest"), sets, percent), "links"))


def _apart(entries: DataFrame, members: DataFrame, links: DataFrame, rounds: int | None) -> tuple[DataFrame, DataFrame]:
    """The entries of lists that hold several components, one for each group and component, and the members with their labels; both stored.

    An entry has the label, its smallest class and that of the list's largest component, main. Labels of
    an unfinished search are enough: equal ones are in one component.
    """
    labels = components(links, rounds=rounds).select(F.col("node").alias("class"), "label")
    labelled = materialise(members.join(labels, "class", "left").withColumn("label", F.coalesce("label", "class")), "labelled")
    sizes = labelled.groupBy("label").agg(F.count(F.lit(1)).alias("size"))
    units = labelled.groupBy("head", "label").agg(F.min(F.struct("class", *MARK_NAMES)).alias("least"), (F.count(F.lit(1)) == 1).alias("one"))
    units = materialise(units.select("head", "label", "least.*", "one").join(sizes, "label"), "units")
    marked = materialise(entries.select("token", "head", "n", "shared", "pos").join(units, "head"), "marked")
    lists = marked.groupBy("token").agg(F.max(F.struct("size", "label")).alias("top"), F.min("label").alias("low"), F.max("label").alias("high")).where("low <> high")
    lists = materialise(lists.select("token", F.col("top.label").alias("main")), "lists")
    return materialise(marked.drop("size").join(lists, "token"), "apart"), labelled


def _labelled_rows(docs: DataFrame, id_col: str, text_col: str, n_words: int, percent: int, row_key: Column | None = None) -> DataFrame:
    """(doc_id, row_key, n_shingles, label, component_id): label names a component for certain, and is null without a set."""
    rows, counted = document_classes(docs, id_col, text_col, n_words, row_key)
    full = rows.where("n_shingles > 0")
    n_tokens = full.agg(F.sum("n_shingles")).first()[0] or 0
    sets = candidate_sets(docs, common_tokens(counted), n_tokens, text_col, n_words, percent)
    labels = components(link_classes(sets, percent))
    classes = full.groupBy("class").agg(F.min("doc_id").alias("least"))
    classes = materialise(classes.join(labels.select(F.col("node").alias("class"), "label"), "class", "left").withColumn("label", F.coalesce("label", "class")), "labelled")
    ids = materialise(classes.groupBy("label").agg(F.min("least").alias("component_id")), "component-ids")
    named = materialise(classes.join(ids, "label").select("class", "label", "component_id"), "named")
    # documents without a set join on a key of their own, so they don't meet in one task
    key = F.when(F.col("n_shingles") > 0, F.col("class")).otherwise(F.encode(F.xxhash64("doc_id").cast("string"), "UTF-8"))
    return rows.withColumn("class", key).join(named, "class", "left").drop("class")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", n_words: int = 5, percent: int = 75) -> DataFrame:
    """(id, n_shingles, component_id): the smallest id that links reach, itself included.

    Two documents link when 100 * |intersection| >= percent * |union| of their shingle sets. Null, empty
    and word-less texts have no set and link with nothing. Rows that repeat an id form one row each and
    share their component. A null id never names a component that holds another id. An empty table
    gives an empty result; other columns are ignored.
    """
    out = _labelled_rows(docs, id_col, text_col, n_words, percent)
    return out.select(F.col("doc_id").alias(id_col), "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", n_words: int = 5, percent: int = 75) -> DataFrame:
    """One row of each component: that with the smallest id (null last), then the smallest hash of its text; all input columns.

    Rows without words stay. Of rows that repeat that id and text any one stays, as nothing tells them
    apart but other columns.
    """
    row_key = F.xxhash64(F.col(text_col))
    rows = _labelled_rows(docs, id_col, text_col, n_words, percent, row_key)
    key = lambda c: F.coalesce(c, F.lit(-(1 << 63))).alias("__id")
    best = rows.where("label is not null").groupBy("label").agg(F.min(F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "row_key")).alias("best"))
    chosen = best.select(key(F.col("best.doc_id")), F.col("best.row_key").alias("__row_key"), F.lit(True).alias("__has_set"))
    rest = rows.where("label is null").select(key(F.col("doc_id")), F.col("row_key").alias("__row_key"), F.lit(False).alias("__has_set")).distinct()
    keep = materialise(chosen.unionByName(rest), "kept-rows")
    keys = ["__id", "__row_key"]
    found = docs.select("*", key(F.col(id_col).cast("long")), row_key.alias("__row_key")).join(keep, keys)
    nth = F.row_number().over(Window.partitionBy(*keys).orderBy(*keys))
    return found.withColumn("__nth", nth).where("__nth = 1 or not __has_set").select(*docs.columns)
