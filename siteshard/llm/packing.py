"""Best-fit packing of token sequences, planned on the histogram of lengths.

The plan places counts, not documents: it has one entry per run of equal pieces, so its size follows the capacity, never the
corpus. Documents then take planned slots by their rank within their length.
"""

from __future__ import annotations

import codecs
import gc
import json
import unicodedata
import zlib
from collections.abc import Iterable, Iterator
from itertools import chain, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from siteshard.llm.common import pin, small_batches, values, worker_cache

CAPACITY = 2048
#: Pieces of one length that are ranked together: a common length is ranked in as many parts as this asks for, each by a task of its own.
RANKED_TOGETHER = 100_000
#: Parts of a length at most, so that the offsets of all parts, which are broadcast, have CAPACITY * MOST_PARTS rows at most.
MOST_PARTS = 1_024
#: Bytes that the memory of chunks takes in a worker at most; bytes of an entry beside its text; chunks looked up at a time; longest chunk that is remembered.
CACHE_BYTES, ENTRY, AT_ONCE, LONG_CHUNK = 144 << 20, 150, 8_000, 64
#: Slots that tell whether a chunk was met before, a byte each: a chunk is remembered from its second time on, as most of the rare ones never come again.
SLOTS = 1 << 23

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


#: How the tokenizer file splits what white space separates (its own pattern).
_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: What may end a chunk of letters as a part of its own, of ASCII.
_MARKS = frozenset(".,;:!?")
_SPECIAL = ("<|startoftext|>", "<|endoftext|>")


def _letters() -> str:
    """The letter that stands for each byte in the tokenizer's vocabulary: itself if it is seen on paper, one from 256 on if not; a space stays, as it parts words."""
    seen = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    others = {c: chr(256 + k) for k, c in enumerate(c for c in range(256) if c not in seen)}
    return "".join(" " if c == 32 else others.get(c, chr(c)) for c in range(256))


_LETTERS = _letters()


class Known(dict):
    """Ids by chunk, with those of the chunks at hand, which are kept for now only."""

    now: dict[str, bytes] = {}

    def __missing__(self, chunk: str) -> bytes:
        return self.now[chunk]


def encoder(tokenizer_path: str):
    """A function from texts to ids as little-endian 32-bit bytes, for the word-end BPE file.

    The tokenizer drops white space and never joins what it or the split pattern separates, so ids are remembered by
    blank-separated chunk; a part of a chunk is a chunk as well. Only parts not seen before are encoded, many in one call. A
    chunk is remembered when it comes a second time; when the memory holds CACHE_BYTES its older half goes. Texts that spell out a special token are encoded whole.
    """
    kept = worker_cache(tokenizer_path)
    if "tokenizer" not in kept:
        import regex
        from tokenizers import Tokenizer

        own = Tokenizer.from_file(tokenizer_path)
        own.no_padding()
        own.no_truncation()
        # Parts are normal forms and split already: only white space parts them, and their bytes are letters of the vocabulary.
        with open(tokenizer_path, encoding="utf-8") as file:
            plain = json.load(file) | {"normalizer": None, "pre_tokenizer": {"type": "WhitespaceSplit"}, "added_tokens": [], "padding": None, "truncation": None}
        ends = np.zeros(own.get_vocab_size() + 1, bool)
        for token, at in own.get_vocab().items():
            ends[at] = token.endswith("</w>")
        kept |= {"tokenizer": own, "plain": Tokenizer.from_str(json.dumps(plain)), "ends": ends, "split": regex.compile(_SPLIT).findall, "chunks": Known(), "bytes": 0, "met": np.zeros(SLOTS, bool), "new": 0}
    tokenizer, plain, ends, split, chunks, met = (kept[k] for k in ("tokenizer", "plain", "ends", "split", "chunks", "met"))
    last_slot = SLOTS - 1

    def whole(text: str) -> bytes:
        return np.array(tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def learn(new: list[str]) -> dict[str, bytes]:
        """The ids of new chunks; those met before are remembered from now on."""
        if kept["new"] > SLOTS // 2:
            met[:] = False
            kept["new"] = 0
        ids_of: dict[str, bytes] = {}
        one: list[str] = []  # of each new chunk the part that it is, or
        several: list[tuple[str, list[str]]] = []  # a chunk and its parts
        whose: list[str] = []
        for w in new:
            if w.isascii():
                form = w.lower()
                if form.isalpha():
                    one.append(form)
                    whose.append(w)
                elif form[:-1].isalpha() and form[-1] in _MARKS:
                    several.append((w, [form[:-1], form[-1]]))
                else:
                    several.append((w, split(form)))
            else:
                normal = unicodedata.normalize("NFC", w)
                form = normal.replace("Σ", "σ").lower()
                if form.isalpha():
                    one.append(form)
                    whose.append(w)
                elif normal == w and (form.isprintable() or all(c.isprintable() or unicodedata.category(c) != "Cn" for c in form)):
                    several.append((w, split(form)))
                else:  # marks to be ordered, or signs that Python doesn't know: the pattern and the tokenizer may have other tables
                    ids_of[w] = whole(w)
        parts = set(one).union(*[p for _, p in several])
        order = []
        for part in parts:
            if part in chunks:
                ids_of[part] = chunks[part]
            else:
                order.append(part)
        if order:
            text = codecs.charmap_decode(" ".join(order).encode(), "strict", _LETTERS)[0]
            ids = np.array(plain.encode_batch_fast([text], add_special_tokens=False)[0].ids, "<u4")
            stops = (4 * (np.flatnonzero(ends[ids]) + 1)).tolist()
            if len(stops) == len(order):
                ids_of.update(zip(order, map(ids.tobytes().__getitem__, map(slice, [0, *stops], stops))))
            else:
                ids_of.update((part, whole(part)) for part in order)
        made = list(map(ids_of.__getitem__, one))
        ids_of.update([(w, b"".join([ids_of[x] for x in p])) for w, p in several])
        ids_of.update(zip(whose, made))
        names = list(set(order).union(new))
        slots = np.fromiter(map(hash, names), np.int64, len(names)) & last_slot
        again = np.flatnonzero(met[slots]).tolist()  # met before, or another of its slot
        met[slots] = True
        for w in map(names.__getitem__, again):
            if len(w) <= LONG_CHUNK:
                chunks[w] = ids_of[w]
                kept["bytes"] += ENTRY + len(w)
        kept["new"] += len(names) - len(again)
        return ids_of

    def together(lists: list[list[str]]) -> Iterator[bytes]:
        """The ids of texts given as chunks; what is new in any of them is encoded in one call."""
        if kept["bytes"] > CACHE_BYTES:
            late = list(islice(chunks.items(), len(chunks) // 2, None))
            chunks.clear()
            chunks.update(late)
            kept["bytes"] = sum(len(w) + ENTRY for w in chunks)
        chunks.now = learn(new) if (new := [w for w in set().union(*lists) if w not in chunks]) else {}
        for own in lists:
            yield b"".join(map(chunks.__getitem__, own))

    def encode_all(texts: Iterable[str]) -> Iterator[bytes]:
        held: list[list[str]] = []
        size = 0
        for text in texts:
            special = "<|" in text and any(s in text for s in _SPECIAL)
            words = [] if special else text.replace("\n", " ").split(" ")
            if size + len(words) > AT_ONCE or special:
                yield from together(held)
                held, size = [], 0
            if special:
                yield whole(text)
            elif len(words) > AT_ONCE:
                yield b"".join([b"".join(together([words[at : at + AT_ONCE]])) for at in range(0, len(words), AT_ONCE)])
            else:
                held.append(words)
                size += len(words)
        yield from together(held)

    return encode_all


def pieces(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, end_id: int = 0) -> DataFrame:
    """docs(doc_id, text) to one row per piece, pinned; a null text is empty and has the end id alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        encode_all, end = encoder(tokenizer_path), np.array([end_id], "<u4").tobytes()
        for batch in batches:
            out: tuple[list, ...] = ([], [], [], [], [])
            texts = (t or "" for t in values(batch.column("text")))
            gc.disable()  # the many lists of words hold no cycles
            try:
                for doc_id, data in zip(batch.column("doc_id").to_pylist(), encode_all(texts)):
                    data += end
                    for k, at in enumerate(range(0, len(data) // 4, capacity)):
                        part = data[4 * at : 4 * (at + capacity)]
                        for column, value in zip(out, (doc_id, k, at, len(part) // 4, zlib.crc32(part))):
                            column.append(value)
            finally:
                gc.enable()
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, kinds)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    with small_batches(docs.sparkSession):
        return pin(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, PIECES))


def plan(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int]]:
    """Best-fit decreasing over counts: (length, rank of the first piece, sequence of that piece, offset) per run.

    The pieces of a run lie at one offset of consecutive sequences.
    """
    runs: list[tuple[int, int, int, int]] = []
    room_of: dict[int, list[tuple[int, int]]] = {}  # free room -> [(first sequence, sequences)]
    made = 0

    def fill(first: int, many: int, room: int, length: int, rank: int, copies: int) -> int:
        """copies pieces in each of many sequences that have the room; returns the next rank."""
        for c in range(copies):
            runs.append((length, rank, first, capacity - room + c * length))
            rank += many
        if room - copies * length:
            room_of.setdefault(room - copies * length, []).append((first, many))
        return rank

    for length in sorted(histogram, reverse=True):
        rank, left = 0, histogram[length]
        for room in sorted(r for r in room_of if r >= length):
            groups = room_of.pop(room) if left else []
            for at, (first, many) in enumerate(groups):
                if not left:
                    room_of.setdefault(room, []).extend(groups[at:])
                    break
                copies = room // length
                used = min(many, left // copies)
                if used:
                    rank, left = fill(first, used, room, length, rank, copies), left - used * copies
                if used < many and left:  # fewer than copies are left
                    rank, first, used, left = fill(first + used, 1, room, length, rank, left), first, used + 1, 0
                if used < many:
                    room_of.setdefault(room, []).append((first + used, many - used))
        if left:
            copies = capacity // length
            if left // copies:
                rank, made, left = fill(made, left // copies, capacity, length, rank, copies), made + left // copies, left % copies
            if left:
                rank, made = fill(made, 1, capacity, length, rank, left), made + 1
    return runs


def pack(parts: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """parts (doc_id, piece, start, length, ids_crc32) with sequence_id and offset. parts is read more than once: pin it.

    Rows that repeat all columns are packed each for itself. A null doc_id is an id like others.
    """
    histogram = {r["length"]: r["n"] for r in parts.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most capacity rows
    spark = parts.sparkSession
    split = spark.createDataFrame([(length, min(MOST_PARTS, n // RANKED_TOGETHER + 1)) for length, n in histogram.items()], "length long, _parts int")
    salted = parts.join(F.broadcast(split), "length").withColumn("_salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.col("_parts")))
    counts = pin(salted.groupBy("length", "_salt").agg(F.count("*").alias("_n")))
    before = F.sum("_n").over(Window.partitionBy("length").orderBy("_salt")) - F.col("_n")
    offsets = counts.select("length", "_salt", before.alias("_before"))
    order = Window.partitionBy("length", "_salt").orderBy("doc_id", "piece", "start", "ids_crc32")
    ranked = salted.withColumn("_rank", F.row_number().over(order) - 1).join(F.broadcast(offsets), ["length", "_salt"]).withColumn("_rank", F.col("_rank") + F.col("_before"))
    runs = sorted(plan(histogram, capacity))
    starts = np.array([(r[0] << 44) + r[1] for r in runs], np.int64)
    first, offset, rank = (np.array([r[k] for r in runs], np.int64) for k in (2, 3, 1))
    names = ["doc_id", "piece", "start", "length", "ids_crc32"]

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, own = (batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("length", "_rank"))
            at = np.searchsorted(starts, (length << 44) + own, side="right") - 1
            yield pa.RecordBatch.from_arrays([*[batch.column(n) for n in names], pa.array(first[at] + own - rank[at]), pa.array(offset[at])], names=[*names, "sequence_id", "offset"])

    return ranked.select(*names, "_rank").mapInArrow(place, f"{PIECES}, sequence_id long, offset long")


def pack_documents(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY) -> DataFrame:
    """Tokenise, cut what is longer than the capacity, and pack. An empty table gives an empty result."""
    own = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text_col}`").alias("text"))
    return pack(pieces(own, tokenizer_path, capacity), capacity)
