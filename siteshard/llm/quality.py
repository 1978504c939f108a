"""Quality classifier: supervised subword embeddings.

A document is the average of learned vectors of hashed words and character n-grams; a softmax over two outputs gives the
score. All labelled rows are dealt by hash into members of about MEMBER rows; each is trained by numpy stochastic gradient
descent in a task of its own, and the mean of the members, by their rows, is the model. The model is linear in the average,
so scoring needs one number per bucket, and a worker remembers the sum of each word it has seen.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from siteshard.llm.common import CACHE_BYTES, give_back, perhaps, pin, small_batches, text_mark, values, without, worker_cache

#: Labelled rows that one member learns from, and bytes of their buckets held at a time: where they take more, the member is several.
MEMBER, MEMBER_BYTES = 4_000, 128 << 20
#: Labelled texts that are handed on to a member at a time.
MET_AT_ONCE = 128
BUCKETS, WIDTH, EPOCHS, RATE, SEED = 1 << 16, 16, 6, 0.5, 11
#: Two buckets beside the hashed ones: a word equal to the one before it (a word bigram of any word), and what every document has.
AGAIN, ALWAYS = BUCKETS, BUCKETS + 1
GRAMS = (3, 4)
#: Bytes that a word remembered takes beside its letters, longest word that is remembered.
ENTRY, LONG_WORD = 260, 64
#: Characters of words hashed, and words of documents looked up, at a time (one word, one document at least).
HASHED_AT_ONCE, WORDS_AT_ONCE = 200_000, 100_000


@dataclass(frozen=True)
class Model:
    """weight[bucket]: the bucket's vector times the difference of the two output vectors."""

    weight: np.ndarray


def buckets(word: str) -> list[int]:
    """Of the word itself and its character n-grams, with marks at both ends; case counts."""
    marked = f"<{word}>"
    grams = {marked[at : at + n] for n in GRAMS for at in range(len(marked) - n + 1)}
    return [zlib.crc32(("w" + word).encode("utf-8", "replace")) & (BUCKETS - 1), *[zlib.crc32(g.encode("utf-8", "replace")) & (BUCKETS - 1) for g in sorted(grams)]]


def _crc_table() -> np.ndarray:
    row = np.arange(256, dtype=np.uint32)
    for _ in range(8):
        row = np.where(row & 1, row >> 1 ^ np.uint32(0xEDB88320), row >> 1)
    return row.astype(np.uint32)


_CRC = _crc_table()


def _grams(words: list[str], n: int) -> tuple[np.ndarray, np.ndarray]:
    """The n-grams of each marked word, each once: place of the word, in order, and bucket."""
    data = np.frombuffer("".join([f"<{w}>" for w in words]).encode("utf-8", "replace"), np.uint8)
    bounds = np.append(np.flatnonzero(data & 0xC0 != 0x80), len(data))  # of characters
    of = np.repeat(np.arange(len(words)), np.fromiter(map(len, words), np.int64, len(words)) + 2)
    at = np.flatnonzero(of[: 1 - n] == of[n - 1 :])
    first, size = bounds[at], bounds[at + n] - bounds[at]
    crc = np.full(len(at), 0xFFFFFFFF, np.uint32)
    least = size.min(initial=4 * n)
    for k in range(int(size.max(initial=0))):
        live = slice(None) if k < least else np.flatnonzero(size > k)
        had = crc[live]
        crc[live] = _CRC[(had ^ data[first[live] + k]) & 0xFF] ^ had >> 8
    found = np.sort(of[at].astype(np.uint64) << 32 | (crc ^ 0xFFFFFFFF))
    found = found[np.append(True, found[1:] != found[:-1])] if len(found) else found
    return (found >> 32).astype(np.int64), (found & (BUCKETS - 1)).astype(np.int64)


def many_buckets(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """buckets() of many words at once: places of words, in order, and buckets."""
    places, found, low = [], [], 0
    while low < len(words):
        high, size = low, 0
        while high < len(words) and (high == low or size + len(words[high]) <= HASHED_AT_ONCE):
            size += len(words[high]) + 2
            high += 1
        part = words[low:high]
        own = np.fromiter((zlib.crc32(("w" + w).encode("utf-8", "replace")) & (BUCKETS - 1) for w in part), np.int64, len(part))
        got = [(np.arange(len(part)), own), *[_grams(part, n) for n in GRAMS]]
        place = np.concatenate([g[0] for g in got])
        order = np.argsort(place, kind="stable")
        places.append(place[order] + low)
        found.append(np.concatenate([g[1] for g in got])[order])
        low = high
    return (np.concatenate(places), np.concatenate(found)) if places else (np.zeros(0, np.int64), np.zeros(0, np.int64))


def _some(texts: Iterable[str | None]) -> Iterator[list[list[str]]]:
    """Texts split into words, a few at a time."""
    held, size = [], 0
    for text in texts:
        held.append((text or "").split())
        size += len(held[-1])
        if size >= WORDS_AT_ONCE:
            yield held
            held, size = [], 0
    if held:
        yield held


def bags(texts: Iterable[str | None]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Buckets of each text and their shares, which add up to 1."""
    for split in _some(texts):
        known = {w: k for k, w in enumerate(dict.fromkeys(chain.from_iterable(split)))}
        place, bucket = many_buckets(list(known))
        ends = np.searchsorted(place, np.arange(len(known) + 1))
        for words in split:
            ids = np.fromiter(map(known.__getitem__, words), np.int64, len(words))
            own, times = np.unique(ids, return_counts=True)
            sizes = ends[own + 1] - ends[own]
            flat = np.repeat(ends[own] - np.cumsum(sizes) + sizes, sizes) + np.arange(sizes.sum())
            count = np.bincount(bucket[flat], np.repeat(times, sizes), BUCKETS + 2)
            count[AGAIN] = (ids[1:] == ids[:-1]).sum()
            count[ALWAYS] = 1
            at = np.flatnonzero(count).astype(np.int32)
            yield at, (count[at] / count.sum()).astype(np.float32)


def _descend(held: list[tuple[np.ndarray, np.ndarray]], labels: list[int]) -> np.ndarray:
    """Stochastic gradient descent on the cross-entropy: Model.weight."""
    random = np.random.default_rng(SEED)
    vectors = random.uniform(-1 / WIDTH, 1 / WIDTH, (BUCKETS + 2, WIDTH))
    out = np.zeros((2, WIDTH))
    shift = [np.minimum(share * len(at), 50.0) / 10 for at, share in held]
    steps, step = EPOCHS * len(held), 0
    for _ in range(EPOCHS):
        for k in random.permutation(len(held)):
            at, share = held[k]
            own = vectors[at]
            mean = share @ own
            z = out @ mean
            p = np.exp(z - z.max())
            error = -p / p.sum()
            error[labels[k]] += 1
            rate = RATE * (1 - step / steps)
            back = error @ out
            out += rate * np.outer(error, mean)
            own += np.outer(shift[k], rate * back)
            vectors[at] = own
            step += 1
    return vectors @ (out[1] - out[0])


def _constant(labels: set[int]) -> Model:
    """With one class or none the score is constant: 1, 0 or 0.5."""
    return Model(np.full(BUCKETS + 2, {0: 0.0, 1: 40.0}[len(labels) > 0] * (1 if 1 in labels else -1)))


def train(texts: list[str], labels: list[int]) -> Model:
    """One member; with one class or none the score is constant."""
    labels = [int(x) for x in labels]
    return Model(_descend(list(bags(texts)), labels)) if len(set(labels)) > 1 else _constant(set(labels))


def sigmoid(x: float) -> float:
    return float(1 / (1 + np.exp(-np.clip(x, -40, 40))))


def _scores(texts: list[list[str]], model: Model, kept: dict) -> list[float]:
    """Scores of split texts. kept: the number of each word seen, and by number the sums of weights and the numbers of buckets."""
    known, n = kept.setdefault("known", {}), sum(map(len, texts))
    if kept.setdefault("used", 0) * ENTRY > CACHE_BYTES:
        known.clear()
        kept["used"] = 0
    used = kept["used"]
    new = [w for w in dict.fromkeys(chain.from_iterable(texts)) if w not in known]
    if new:
        place, bucket = many_buckets(new)
        size = used + len(new)
        if size > len(kept.get("sums", ())):
            for name, kind in (("sums", np.float64), ("sizes", np.int32)):
                wider = np.zeros(size + size // 4, kind)
                wider[:used] = kept.get(name, wider)[:used]
                kept[name] = wider
        kept["sums"][used:size] = np.bincount(place, model.weight[bucket], len(new))
        kept["sizes"][used:size] = np.bincount(place, minlength=len(new))
        known.update(zip(new, range(used, size)))
        kept["used"] = size
    ids = np.fromiter(map(known.__getitem__, chain.from_iterable(texts)), np.int64, n)
    of = np.repeat(np.arange(len(texts)), [len(words) for words in texts])
    again = np.bincount(of[1:][(ids[1:] == ids[:-1]) & (of[1:] == of[:-1])], minlength=len(texts))
    total, many = (np.bincount(of, kept[k][ids], len(texts)) if n else np.zeros(len(texts)) for k in ("sums", "sizes"))
    for w in new:
        if len(w) > LONG_WORD:
            del known[w]
    return [sigmoid(x) for x in (total + model.weight[ALWAYS] + again * model.weight[AGAIN]) / (many + 1 + again)]


def scores(texts: Iterable[str | None], model: Model, kept: dict) -> list[float]:
    return [x for some in _some(texts) for x in _scores(some, model, kept)]


def held_out(id_col: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo 5, is 0; a null id is never held out."""
    return F.coalesce(F.crc32(F.col(f"`{id_col}`").cast("string").cast("binary")) % 5 == 0, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "quality") -> Model:
    """docs(doc_id, text), labels(doc_id, label_col): learn from all rows that are not held out. Rows without a label or text count not."""
    docs = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    marked = pin(labels.where(~held_out() & F.col(label_col).isNotNull() & F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("_id"), F.col(label_col).cast("int").alias("_label")))
    members = max(1, -(-docs.select("doc_id").join(marked, F.col("doc_id") == F.col("_id")).count() // MEMBER))
    with small_batches(docs.sparkSession):
        learned = pin(_dealt(docs, marked, members).mapInArrow(_learned, "_member long, piece int, n long, low int, high int, weight binary"))
        groups = learned.withColumn("_group", F.pmod(F.xxhash64("_member"), F.lit(16))).repartition(16, "_group").sortWithinPartitions("_group", "_member", "piece")
        got = sorted(groups.mapInArrow(_sums, "_group long, n long, low int, high int, weight binary").collect(), key=lambda r: r["_group"])  # 16 models at most
    classes = {x for r in got for x in (r["low"], r["high"])}
    if len(classes) < 2:
        return _constant(classes)
    return Model(sum(np.frombuffer(r["weight"]) for r in got) / sum(r["n"] for r in got))


def _dealt(docs: DataFrame, marked: DataFrame, members: int) -> DataFrame:
    """docs(doc_id, text) and marked(_id, _label) by member, for _met: of each id first its labels, without a text, then its texts, without a label.

    A text is shuffled once, with its member. Labels are taken to the members of their ids' texts by ids alone; a join at the
    members would deal the texts out again, by the ids as well.
    """
    member = F.pmod(F.xxhash64(F.lit("member"), "doc_id", "text"), F.lit(members)).alias("_member")
    known = docs.where(F.col("text").isNotNull())
    placed = known.select("doc_id", member).distinct().join(marked, F.col("doc_id") == F.col("_id")).select("_member", "doc_id", F.lit(None).cast("string").alias("text"), "_label")
    texts = perhaps(known, "doc_id", marked.select("_id")).select(member, "doc_id", "text", F.lit(None).cast("int").alias("_label"))
    dealt = texts.unionByName(placed).repartition(members, "_member").withColumn("_order", F.xxhash64("doc_id"))
    return dealt.sortWithinPartitions("_member", "_order", "doc_id", F.col("text").asc_nulls_first(), "_label").select("_member", "doc_id", "_label", "text")


def _met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of _dealt to _member, _label, text: each text once for each label of its id; one without labels goes. Called in a task."""
    now, labels = None, []
    for batch in batches:
        at, got = [], []
        for k, (*key, label, bare) in enumerate(zip(*[batch.column(c).to_pylist() for c in ("_member", "doc_id", "_label")], batch.column("text").is_null().to_pylist())):
            if key != now:
                now, labels = key, []
            if bare:
                labels.append(label)
            else:
                at += [k] * len(labels)
                got += labels
        for low in range(0, len(at), MET_AT_ONCE):
            own = pa.array(at[low : low + MET_AT_ONCE], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("_member").take(own), pa.array(got[low : low + MET_AT_ONCE], pa.int32()), batch.column("text").take(own)], names=["_member", "_label", "text"])


def _learned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    return _members(_met(batches))


def _members(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of one or more members, each member's rows together, to what each has learned, times its rows. Called in a task."""
    worker_cache("members")  # what other operators remember goes
    held, labels, size, now, piece = [], [], 0, None, 0

    def learned() -> pa.RecordBatch:
        weight = _descend(held, labels) * len(labels)
        columns = [pa.array([now], pa.int64()), pa.array([piece], pa.int32()), pa.array([len(labels)], pa.int64()), pa.array([min(labels)], pa.int32()), pa.array([max(labels)], pa.int32()), pa.array([weight.tobytes()], pa.binary())]
        held.clear()
        labels.clear()
        return pa.RecordBatch.from_arrays(columns, names=["_member", "piece", "n", "low", "high", "weight"])

    for batch in batches:
        for member, label, bag in zip(batch.column("_member").to_pylist(), batch.column("_label").to_pylist(), bags(values(batch.column("text")))):
            if held and (member != now or size >= MEMBER_BYTES):
                yield learned()
                piece, size = (piece + 1 if member == now else 0), 0
            now = member
            held.append(bag)
            labels.append(label)
            size += bag[0].nbytes + 2 * bag[1].nbytes + 400  # three arrays, their heads and places in lists
    if held:
        yield learned()
    give_back()


def _sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of _members by group, each group's together, added up. Called in a task."""
    now, total = None, None
    names = ["n", "low", "high"]

    def row() -> pa.RecordBatch:
        columns = [pa.array([now], pa.int64()), pa.array([total[0]], pa.int64()), pa.array([total[1]], pa.int32()), pa.array([total[2]], pa.int32()), pa.array([total[3].tobytes()], pa.binary())]
        return pa.RecordBatch.from_arrays(columns, names=["_group", *names, "weight"])

    for batch in batches:
        for group, n, low, high, weight in zip(batch.column("_group").to_pylist(), *[batch.column(c).to_pylist() for c in names], values(batch.column("weight"), 8)):
            weight = np.frombuffer(weight)
            if now is not None and group != now:
                yield row()
            total = (n, low, high, weight) if group != now else (total[0] + n, min(total[1], low), max(total[2], high), total[3] + weight)
            now = group
    if now is not None:
        yield row()


def score(docs: DataFrame, model: Model, threshold: float = 0.3) -> DataFrame:
    """docs(doc_id, text) to doc_id, held_out, score, predicted and _mark (of the text), pinned. A null text scores as an empty one; repeated rows score alike."""
    key = f"quality{zlib.crc32(model.weight.tobytes())}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = worker_cache(key)
        for batch in batches:
            got = scores(values(batch.column("text")), model, known)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("_mark"), pa.array(got, pa.float64())], names=["doc_id", "_mark", "score"])

    own = docs.select(F.col("doc_id").cast("long"), text_mark(F.col("text")).alias("_mark"), F.col("text").cast("string"))
    with small_batches(docs.sparkSession):
        scored = pin(own.mapInArrow(run, "doc_id long, _mark long, score double"))
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"), "_mark")


def _classified(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, threshold: float) -> DataFrame:
    own = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text_col}`").alias("text"))
    return score(own, fit(own, labels), threshold)


def classify(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.3) -> DataFrame:
    """One row per row of docs: doc_id, held_out, score (0 to 1), predicted.

    A null text scores as an empty one, and an empty one as what every document has in common. Ids may be null (never held
    out, never learned from) or repeat; rows that repeat id and text score alike. Labels without a document, and rows of labels
    that repeat, are read as they stand. With labels of one class all scores are 0 or 1, without labels 0.5. Columns of docs
    beside the two named are not read. An empty table gives an empty result.
    """
    return _classified(docs, labels, id_col, text_col, threshold).drop("_mark")


def good_documents(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.3) -> DataFrame:
    """docs without those that score under the threshold, each row by its own text, also where its id is null or repeats."""
    judged = _classified(docs, labels, id_col, text_col, threshold)
    gone = pin(judged.where("predicted = 0").select("doc_id", "_mark").distinct())
    return without(docs, [F.col(f"`{id_col}`").cast("long"), text_mark(F.col(f"`{text_col}`"))], gone)
