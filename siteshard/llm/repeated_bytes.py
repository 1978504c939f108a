"""Removal of long byte strings that repeat anywhere in the corpus.

Column-wise construction of a suffix order over many documents needs a round per symbol of the longest one. Here its
documents are contexts of at most SIDE + SPAN bytes: each string of SPAN bytes lies in the context of its anchor, equal strings
about equal anchors, so contexts of one anchor, aligned at it, are all that must be ordered together. Contexts that occur
unchanged elsewhere need no comparison and one of each kind stands for all.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from siteshard.llm.common import Scratch, bloom, bloom_slots, filter_bits, perhaps, pin, probe, small_batches, values

Keep = Callable[[DataFrame], DataFrame]

#: Strings of SPAN bytes are compared; an anchor is GRAM bytes, least by hash among the WINDOW places it can have in a SPAN.
SPAN, GRAM = 200, 64
WINDOW = SPAN - GRAM + 1
SIDE = SPAN - GRAM
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
#: Texts are cut into overlapping pieces of so many bytes, so that a place fits the low bits of a hash.
_BITS = np.uint64(20)
PIECE = 1 << 20
_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64, at least n of each."""
    if len(_powers.get("up", ())) < n:
        size = max(1 << 16, 1 << (n - 1).bit_length())
        for name, base in (("up", _BASE), ("down", _INVERSE)):
            own = np.full(size, base, np.uint64)
            own[0] = 1
            _powers[name] = np.multiply.accumulate(own)
    return _powers["up"], _powers["down"]


def _least(x: np.ndarray, width: int) -> np.ndarray:
    """Least of each run of width values, by running minima of blocks."""
    blocks = -(-len(x) // width)
    padded = np.full(blocks * width, np.iinfo(np.uint64).max, np.uint64)
    padded[: len(x)] = x
    grid = padded.reshape(blocks, width)
    ahead = np.minimum.accumulate(grid, axis=1).ravel()
    back = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    many = len(x) - width + 1
    return np.minimum(back[:many], ahead[width - 1 : width - 1 + many])


def _hashes(data: np.ndarray) -> np.ndarray:
    """Hash of the GRAM bytes at each place."""
    n = len(data)
    up, down = powers(n + 1)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(data.astype(np.uint64) * down[:n], out=sums[1:])
    x = (sums[GRAM:] - sums[: n - GRAM + 1]) * up[: n - GRAM + 1]
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(29))


def contexts(data: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """first, last, anchor, hash: the strings of SPAN bytes that start from first to last have their anchor at one place.

    Each string of SPAN bytes is in one context, and its anchor (the leftmost of least hash) follows from its bytes alone,
    so equal strings lie alike about equal anchors.
    """
    parts = []
    for at in range(0, len(data) - SPAN + 1, PIECE - SPAN + 1):
        x = _hashes(data[at : at + PIECE])
        place = (_least((x >> _BITS << _BITS) | np.arange(len(x), dtype=np.uint64), WINDOW) & np.uint64(PIECE - 1)).astype(np.int64)
        new = np.flatnonzero(np.concatenate([[True], place[1:] != place[:-1]]))
        last = np.append(new[1:], len(place)) - 1
        parts.append((new + at, last + at, place[new] + at, x[place[new]]))
    return tuple(np.concatenate([p[k] for p in parts]) for k in range(4))  # type: ignore[return-value]


def columnwise(group: np.ndarray, rows: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """Which windows of SPAN symbols of a row also lie in another row of its group at the same column: (row, column) booleans.

    rows: contexts as short documents, aligned by their anchor, groups contiguous; row r has symbols in columns first[r] to
    last[r] - 1. Documents are built into one sorted collection column by column: each round puts one symbol before every
    document, the stable order by that symbol gives the next order of suffixes, and common prefixes of neighbours follow
    from those of the round before by a running minimum.
    """
    many, columns = rows.shape
    order, common = np.arange(many), np.zeros(many, np.int64)
    found = np.zeros((many, columns - SPAN + 1), bool)
    base = group.astype(np.int64) * 512
    for column in range(columns - 1, -1, -1):
        inside = (column >= first) & (column < last)
        # Outside a document stands a symbol of the row's own, so that nothing matches it.
        key = base + np.where(inside, rows[:, column], 256)
        own = key[order]
        turn = np.argsort(own, kind="stable")
        new, keys = order[turn], own[turn]
        joined = np.zeros(many, bool)
        joined[1:] = (keys[1:] == keys[:-1]) & inside[new[1:]]
        prefix = np.zeros(many, np.int64)
        at = np.flatnonzero(joined)
        if len(at):
            start, stop = turn[at - 1] + 1, turn[at] + 1
            near = stop - start == 1
            prefix[at[near]] = common[start[near]] + 1
            far = ~near
            if far.any():
                bounds = np.stack([start[far], stop[far]], 1).ravel()
                prefix[at[far]] = np.minimum.reduceat(np.append(common, 0), bounds)[::2] + 1
        order, common = new, prefix
        if column <= columns - SPAN:
            long = common >= SPAN
            found[order[long], column] = True
            found[order[np.flatnonzero(long) - 1], column] = True
    return found


#: Contexts of one anchor up to which they are compared in one task; the windows of more frequent anchors are counted by their hashes.
TOGETHER = 2_048
#: Contexts that one task builds a collection of at a time.
BATCH = 16_384

_FOUND = "d long, t long, start long, span int, place int, a long, c long"
_CONTEXT = "a long, c long, place int, m long, body binary"
_COVER = "a long, c long, low int, high int"


def _find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    import xxhash

    for batch in batches:
        out: tuple[list, ...] = ([], [], [], [], [], [], [])
        for d, t, body in zip(batch.column("d").to_pylist(), batch.column("t").to_pylist(), values(batch.column("body"))):
            if len(body) < SPAN:
                continue
            first, last, place, hashed = contexts(np.frombuffer(body, np.uint8))
            span, place = last - first + SPAN, place - first
            marks = [xxhash.xxh64_intdigest(body[f : f + s], p) for f, s, p in zip(first.tolist(), span.tolist(), place.tolist())]
            for column, more in zip(out, (np.full(len(first), d), np.full(len(first), t), first, span.astype(np.int32), place.astype(np.int32), hashed.view(np.int64), np.array(marks, np.uint64).view(np.int64))):
                column.append(more)
        kinds = (np.int64, np.int64, np.int64, np.int32, np.int32, np.int64, np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c) if c else np.zeros(0, k)) for c, k in zip(out, kinds)], names=["d", "t", "start", "span", "place", "a", "c"])


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The bytes of the contexts wanted of each text."""
    for batch in batches:
        out: tuple[list, ...] = ([], [], [], [], [])
        for body, wanted in zip(values(batch.column("body")), batch.column("wanted").to_pylist()):
            for w in wanted:
                for column, value in zip(out, (w["a"], w["c"], w["place"], w["m"], body[w["start"] : w["start"] + w["span"]])):
                    column.append(value)
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds)], names=["a", "c", "place", "m", "body"])


def _runs(flags: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, first and last place of each run of set flags in the rows of a table."""
    edge = np.diff(np.pad(flags.astype(np.int8), ((0, 0), (1, 1))), axis=1)
    row, first = np.nonzero(edge == 1)
    return row, first, np.nonzero(edge == -1)[1] - 1


def _compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Contexts sorted by anchor to the byte ranges of them that lie in another context of the anchor."""

    def emit(part: pa.Table) -> pa.RecordBatch:
        a, c, place = (part.column(n).to_numpy() for n in ("a", "c", "place"))
        rows, first = np.zeros((len(a), SIDE + SPAN), np.uint8), (SIDE - place).astype(np.int64)
        last = first.copy()
        for k, body in enumerate(part.column("body").to_pylist()):
            rows[k, first[k] : first[k] + len(body)] = np.frombuffer(body, np.uint8)
            last[k] += len(body)
        row, low, high = _runs(columnwise(np.cumsum(np.append(0, a[1:] != a[:-1])), rows, first, last))
        return pa.RecordBatch.from_arrays([pa.array(a[row]), pa.array(c[row]), pa.array((low - first[row]).astype(np.int32)), pa.array((high - first[row] + SPAN).astype(np.int32))], names=["a", "c", "low", "high"])

    held: list[pa.RecordBatch] = []
    for batch in batches:
        held.append(batch)
        if sum(b.num_rows for b in held) < BATCH:
            continue
        part = pa.Table.from_batches(held)
        a = part.column("a").to_numpy()
        whole = int(np.flatnonzero(a != a[-1])[-1]) + 1 if (a != a[-1]).any() else 0
        if whole:
            yield emit(part.slice(0, whole))
        held = part.slice(whole).to_batches()
    if sum(b.num_rows for b in held):
        yield emit(pa.Table.from_batches(held))


def _windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    import xxhash

    for batch in batches:
        out: tuple[list, ...] = ([], [], [], [], [])
        for a, c, place, body in zip(*[batch.column(n).to_pylist() for n in ("a", "c", "place", "body")]):
            for at in range(len(body) - SPAN + 1):
                digest = xxhash.xxh128_digest(body[at : at + SPAN])
                for column, value in zip(out, (a, c, at, int.from_bytes(digest[:8], "little", signed=True), int.from_bytes(digest[8:], "little", signed=True))):
                    column.append(value)
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, kinds)], names=["a", "c", "low", "w1", "w2"])


def _strip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts without the ranges covered."""
    import hashlib

    for batch in batches:
        size, removed, spans, digest, kept = [], [], [], [], []
        for body, ranges in zip(values(batch.column("body")), batch.column("ranges").to_pylist()):
            parts, at, runs, gone = [], 0, 0, 0
            for r in sorted(ranges or [], key=lambda r: r["low"]):
                low, high = r["low"], r["high"]
                if low > at or not runs:
                    parts.append(body[at:low])
                    runs, gone, at = runs + 1, gone + high - low, high
                elif high > at:
                    gone, at = gone + high - at, high
            parts.append(body[at:])
            left = b"".join(parts)
            for column, value in zip((size, removed, spans, digest, kept), (len(body), gone, runs, hashlib.sha256(left).hexdigest(), left)):
                column.append(value)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *[pa.array(x, pa.int64()) for x in (size, removed, spans)], pa.array(digest, pa.string()), pa.array(kept, pa.binary())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])


def covered(own: DataFrame, keep: Keep) -> DataFrame:
    """own(d, t, body), d and t naming a text: (d, t, low, high), byte ranges covered by repeated strings of SPAN bytes."""
    found = keep(own.mapInArrow(_find, _FOUND))
    again = keep(found.groupBy("a").agg(F.count("*").alias("n")).where("n > 1").select("a"))
    found = keep(perhaps(found, "a", again))
    kinds = keep(found.groupBy("a", "c").agg(F.count("*").alias("n"), F.min(F.struct("d", "t", "start", "span", "place")).alias("one")))
    several = keep(kinds.groupBy("a").agg(F.count("*").alias("m")).where("m > 1"))
    # One context of each kind is compared with the other kinds of its anchor; kinds that occur twice are covered whole.
    wanted = keep(kinds.join(several, "a").select("a", "c", "m", "one.*"))
    by_text = keep(wanted.groupBy("d", "t").agg(F.collect_list(F.struct("a", "c", "place", "m", "start", "span")).alias("wanted")))
    texts = perhaps(own, "d", keep(by_text.select("d").distinct()))
    cut = keep(texts.dropDuplicates(["d", "t"]).join(by_text, ["d", "t"]).select("body", "wanted").mapInArrow(_cut, _CONTEXT))
    few = cut.where(F.col("m") <= TOGETHER).repartition("a").sortWithinPartitions("a")
    ranges = few.mapInArrow(_compare, _COVER)
    marks = keep(cut.where(F.col("m") > TOGETHER).mapInArrow(_windows, "a long, c long, low int, w1 long, w2 long"))
    twice = keep(marks.groupBy("w1", "w2").agg(F.count("*").alias("n")).where("n > 1").select("w1", "w2"))
    counted = marks.join(twice, ["w1", "w2"]).select("a", "c", "low", (F.col("low") + SPAN).alias("high"))
    whole = kinds.where("n > 1").select("a", "c", F.lit(0).alias("low"), F.col("one.span").alias("high"))
    cover = keep(ranges.unionByName(counted).unionByName(whole))
    return found.join(cover, ["a", "c"]).select("d", "t", (F.col("start") + F.col("low")).alias("low"), (F.col("start") + F.col("high")).alias("high"))


def remove_repeated(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_bytes: bool = True) -> DataFrame:
    """One row per row of docs, pinned: doc_id, n_bytes, n_removed, n_spans, kept_sha256 and, with_bytes, kept (binary: cuts may split a character).

    Every byte in a string of SPAN bytes that also starts elsewhere, in the same text or another, goes from all its places;
    what is left is not judged again. Null texts are empty, ids may be null or repeat (a row listed twice repeats its whole
    text), texts of under SPAN bytes stay whole. Columns of docs beside the two named are not read. An empty table gives an
    empty result.
    """
    scratch = Scratch(docs.sparkSession)
    body = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    own = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.coalesce(F.col(f"`{id_col}`").cast("long"), F.lit(-(2**63))).alias("d"), F.xxhash64(body).alias("t"), body.cast("binary").alias("body"))
    with small_batches(docs.sparkSession):
        try:
            ranges = pin(covered(own.select("d", "t", "body"), scratch.keep).groupBy("d", "t").agg(F.collect_set(F.struct("low", "high")).alias("ranges")))
        finally:
            scratch.drop()
        bits = filter_bits(ranges.count())
        probed = probe(own, bloom(ranges.select(F.explode(bloom_slots([F.col("d")], bits)).alias("slot"))), [F.col("d")], bits, "_maybe")
        none = F.lit(None).cast("array<struct<low:bigint,high:bigint>>")
        clear = probed.where("not _maybe").select("doc_id", "body", none.alias("ranges"))
        touched = probed.where("_maybe").join(ranges, ["d", "t"], "left").select("doc_id", "body", "ranges")
        out = clear.unionByName(touched).mapInArrow(_strip, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
        return pin(out if with_bytes else out.drop("kept"))
