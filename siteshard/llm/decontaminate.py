"""Benchmark decontamination by latent semantic retrieval.

Benchmark items and all documents give a TF-IDF space, reduced by a distributed randomised SVD that reads every word of every
document. Each passage of every document is scored against the items by cosine, and candidates are verified by the longest
common subsequence of words and a check of the item's answer part. Texts are split into words once for a block of items; what
follows reads the numbers of their words.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import islice, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from siteshard.llm.common import Scratch, give_back, pin, small_batches, spread_files, text_mark, values, without, worker_cache

#: Documents that the space is fitted on: None is all; a number takes those of smallest hash, for trials of what a smaller fit would lose.
SAMPLE: int | None = None
#: Tasks for each core in a pass of the fit, each with one matrix to add up; cells of a matrix of documents by words at a time.
FIT_TASKS, CELLS = 2, 2_000_000
#: The items together count ITEM_SHARE times all documents together in the fit, however many there are, so that the space keeps what tells items apart.
RANK, OVERSAMPLE, SEED, ITEM_SHARE = 192, 16, 5, 10.0
#: Words in a passage, words from one passage to the next (a divisor); items searched for in one pass.
PASSAGE, STRIDE, BLOCK = 40, 10, 2_000
#: A passage is a candidate of an item from this cosine with the item, or with a passage of an item longer than one, on.
COSINE = 0.45
#: Words of documents looked up, and passages compared, at a time.
WORDS_AT_ONCE, PASSAGES_AT_ONCE = 100_000, 2_048
#: An item is found where so much of its words lies in order, or so much if the answer part is found as well.
SUBSEQUENCE, WITH_ANSWER, ANSWER = 0.8, 0.5, 0.6
#: Items of at most so many words (64 at most, a bit each) are sought in many texts at once, longer ones one by one.
BITS = 64


_WORD = re.compile(r"\w+")
#: Bytes of UTF-8 text; what ends a word in ASCII is a space.
_SPACED = bytes(c if c > 127 or chr(c).isalnum() or c == ord("_") else 32 for c in range(256))


def words(text: str) -> list[str]:
    """Lower-case runs of letters, digits and underscores."""
    low = text.lower()
    if not low.isascii():
        ends = [c for c in set(low) if not c.isascii() and not c.isalnum()]
        if len(ends) > 16:
            return _WORD.findall(low)
        for c in ends:
            low = low.replace(c, " ")
    return low.encode().translate(_SPACED).decode().split()


def answer_part(text: str) -> list[str]:
    """The words of the last sentence of an item, or its last five words if that is the whole item or has under three."""
    own = words(text)
    sentences = [w for w in (words(x) for x in re.split(r"[.!?\n]+", text)) if w]
    last = sentences[-1] if sentences else []
    return last if 3 <= len(last) < len(own) else own[-5:]


def common_subsequence(a: list[int], b: list[int]) -> int:
    """Length of the longest common subsequence, bit-parallel over a."""
    places: dict[int, int] = {}
    for at, w in enumerate(a):
        places[w] = places.get(w, 0) | (1 << at)
    full = (1 << len(a)) - 1
    row = full
    for w in b:
        hit = row & places.get(w, 0)
        if hit:
            row = ((row + hit) | (row & ~hit)) & full
    return len(a) - bin(row).count("1")


@dataclass
class Index:
    vocabulary: dict[str, int]
    vectors: np.ndarray  # weight of a word times its place in the reduced space; zeros for other words
    items: list[tuple[int, list[int], list[int]]]  # id, words, answer part; by id
    targets: np.ndarray  # unit vectors of the items, and of the passages of items longer than one
    owners: np.ndarray  # whose they are, as places in items


def _look_up(text: str, vocabulary: dict[str, int]) -> np.ndarray:
    """Number of each word of a text in the vocabulary, len(vocabulary) for others."""
    found = words(text)
    return np.fromiter(map(vocabulary.get, found, repeat(len(vocabulary))), np.int64, len(found))


def _passages(at: np.ndarray) -> np.ndarray:
    """Starts of the passages of a text of so many words."""
    return np.arange(0, max(1, len(at) - PASSAGE + STRIDE), STRIDE)


def numbered(docs: DataFrame, vocabulary: dict[str, int]) -> DataFrame:
    """docs(doc_id, text), with _mark or without, to doc_id, _mark and the numbers of the text's words (see _numbers), in order."""
    if "_mark" not in docs.columns:
        docs = docs.withColumn("_mark", text_mark(F.col("text")))
    kind = _kind(len(vocabulary))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_cache("benchmark")  # what other operators remember goes
        for batch in batches:
            found = [_look_up(text or "", vocabulary).astype(kind).tobytes() for text in values(batch.column("text"))]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("_mark"), pa.array(found, pa.binary())], names=["doc_id", "_mark", "words"])

    return docs.select("doc_id", "_mark", "text").mapInArrow(run, "doc_id long, _mark long, words binary")


def _kind(many: int) -> str:
    return "<u2" if many < 1 << 16 else "<u4"


def _numbers(column: pa.Array, many: int) -> Iterator[np.ndarray]:
    """The words of each text as numbers in a vocabulary of so many, many for others."""
    for data in values(column):
        yield np.frombuffer(data, _kind(many)).astype(np.int64)


def _counts(texts: Iterator[np.ndarray], many: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """How often words stand in texts, at most CELLS cells (one text at least) at a time: the words, by number; texts x words."""
    while held := list(islice(texts, max(1, CELLS // many))):
        word = np.concatenate(held)
        inside = word < many
        word, row = word[inside], np.repeat(np.arange(len(held)), [len(t) for t in held])[inside]
        own = np.flatnonzero(np.bincount(word, minlength=many))
        place = np.zeros(many, np.int64)
        place[own] = np.arange(len(own))
        yield own, np.bincount(row * len(own) + place[word], minlength=len(held) * len(own)).reshape(len(held), len(own))


def _units(counts: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Rows of length one; zeros where a text has no word."""
    rows = counts.astype(np.float32)
    rows *= weight.astype(np.float32)
    rows /= np.maximum(np.linalg.norm(rows, axis=1, keepdims=True), 1e-12)
    return rows


def _add_projected(total: np.ndarray, texts: Iterator[np.ndarray], weight: np.ndarray, right: np.ndarray, gram: bool) -> None:
    """Adds X'X right to total, or right'X'X right; X: the unit rows of the texts."""
    for own, counts in _counts(texts, len(weight)):
        rows = _units(counts, weight[own])
        projected = rows @ right[own]
        if gram:
            total += projected.T @ projected
        else:
            total[own] += rows.T @ projected


def _few_tasks(numbers: DataFrame) -> DataFrame:
    return numbers.select("words").coalesce(FIT_TASKS * numbers.sparkSession.sparkContext.defaultParallelism)


def document_frequency(numbers: DataFrame, many: int) -> np.ndarray:
    """In how many documents each word of the vocabulary stands, and how many documents there are; all are read."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(many + 1, np.int64)
        for batch in batches:
            total[many] += batch.num_rows
            for own, counts in _counts(_numbers(batch.column("words"), many), many):
                total[own] += (counts > 0).sum(0)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(many + 1)), pa.array(total)], names=["word", "n"])

    rows = _few_tasks(numbers).mapInArrow(run, "word long, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()  # the items' words
    out = np.zeros(many + 1)
    for r in rows:
        out[r["word"]] = r["n"]
    return out


def corpus_sums(numbers: DataFrame, weight: np.ndarray, right: np.ndarray, gram: bool) -> np.ndarray:
    """X'X right, or right'X'X right, over the unit rows X of all documents: a matrix for each task, added up on executors by stretches of rows."""
    many, width = right.shape
    high = width if gram else many
    step = max(1, (1 << 20) // (8 * width))
    right = right.astype(np.float32)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((high, width))
        for batch in batches:
            _add_projected(total, _numbers(batch.column("words"), many), weight, right, gram)
        for at in range(0, high, step):
            yield pa.RecordBatch.from_arrays([pa.array([at], pa.int64()), pa.array([total[at : at + step].tobytes()], pa.binary())], names=["at", "part"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for at, part in zip(batch.column("at").to_pylist(), values(batch.column("part"), 1)):
                sums[at] = sums[at] + np.frombuffer(part) if at in sums else np.frombuffer(part)
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int64()), pa.array([x.tobytes() for x in sums.values()], pa.binary())], names=["at", "part"])

    shape = "at long, part binary"
    out = np.zeros((high, width))
    for r in _few_tasks(numbers).mapInArrow(run, shape).repartition("at").mapInArrow(add, shape).collect():  # one matrix of the items' words x width
        out[r["at"] : r["at"] + step] = np.frombuffer(r["part"]).reshape(-1, width)
    return out


def randomised_svd(numbers: DataFrame, n: int, items: list[np.ndarray], weight: np.ndarray) -> np.ndarray:
    """Right singular vectors (words x rank) of the weighted rows of n documents and of the items' passages, all of which count ITEM_SHARE times as much."""
    many = len(weight)
    rank = min(RANK, many)
    width = min(many, rank + OVERSAMPLE)
    passages = [t[k : k + PASSAGE] for t in items for k in _passages(t)]

    def gather(right: np.ndarray, gram: bool) -> np.ndarray:
        total = np.zeros((width, width) if gram else (many, width))
        _add_projected(total, iter(passages), weight, right.astype(np.float32), gram)
        return total * (ITEM_SHARE / len(passages)) + corpus_sums(numbers, weight, right, gram) / max(1, n)

    test = np.random.default_rng(SEED).standard_normal((many, width))
    basis, _ = np.linalg.qr(gather(test, False))
    _, turn = np.linalg.eigh(gather(basis, True))
    return basis @ turn[:, ::-1][:, :rank]


def vocabulary_of(items: list[tuple[int, str]]) -> dict[str, int]:
    """The words of the items, numbered."""
    return {w: k for k, w in enumerate(sorted({w for _, t in items for w in words(t)}))}


def build(docs: DataFrame, items: list[tuple[int, str]]) -> Index | None:
    """Index of the items that have words, fitted on docs(doc_id, text); None if none has."""
    vocabulary = vocabulary_of(items)
    return fit(pin(numbered(docs, vocabulary)), items, vocabulary) if vocabulary else None


def fit(numbers: DataFrame, items: list[tuple[int, str]], vocabulary: dict[str, int]) -> Index:
    """Index of the items that have words, fitted on all documents; numbers: as numbered() gives them, kept, as it is read three times."""
    many = len(vocabulary)
    own = [(i, [vocabulary[x] for x in words(t)], [vocabulary[x] for x in answer_part(t)]) for i, t in items]
    own = sorted((x for x in own if x[1]), key=lambda x: x[0])
    seen = document_frequency(numbers, many)
    n = int(seen[many])
    weight = np.maximum(np.log((1 + n) / (1 + seen[:many])), 0.05)
    if SAMPLE is not None:
        numbers, n = pin(numbers.orderBy(F.xxhash64("doc_id", "_mark"), "words").limit(SAMPLE)), min(n, SAMPLE)
    vectors = randomised_svd(numbers, n, [np.array(w) for _, w, _ in own], weight) * weight[:, None]
    targets, owners = [], []
    for k, (_, own_words, _) in enumerate(own):
        for part in _parts(own_words):
            vector = vectors[part].sum(0)
            targets.append(vector / (np.linalg.norm(vector) or 1))
            owners.append(k)
    return Index(vocabulary, np.vstack([vectors, np.zeros(vectors.shape[1])]).astype(np.float32), own, np.stack(targets).astype(np.float32), np.array(owners))


def _parts(numbers: list[int]) -> list[list[int]]:
    """An item and, if it is longer than a passage, its passages, half a passage apart, the last at its end: no passage of a document holds more of it."""
    last = len(numbers) - PASSAGE
    return [numbers] if last <= 0 else [numbers] + [numbers[k : k + PASSAGE] for k in [*range(0, last, PASSAGE // 2), last]]


_RESULT = "doc_id long, _mark long, item_id long, cosine double, subsequence double, contaminated boolean"


def search(docs: DataFrame, index: Index) -> DataFrame:
    """docs(doc_id, text), or what numbered() made of it: the best item of each document, if any is a candidate, and the verdict."""
    many = len(index.vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        places = Places(index)
        for batch in batches:
            got, held, size = [], [], 0
            for text in _numbers(batch.column("words"), many):
                held.append(text)
                size += len(text)
                if size >= WORDS_AT_ONCE:
                    got += _judged(held, index, places)
                    held, size = [], 0
            got += _judged(held, index, places)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("_mark"), pa.array([g[0] for g in got], pa.int64()), pa.array([round(g[1], 4) for g in got], pa.float64()), pa.array([round(g[2], 6) for g in got], pa.float64()), pa.array([g[3] for g in got], pa.bool_())],
                names=["doc_id", "_mark", "item_id", "cosine", "subsequence", "contaminated"],
            )

    return (docs if "words" in docs.columns else numbered(docs, index.vocabulary)).mapInArrow(run, _RESULT)


def _found(texts: list[np.ndarray], index: Index) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For each passage and target that are near: the text, as its place in texts, the start of the passage, the item, as its place, and the cosine. By text and start."""
    width = PASSAGE // STRIDE
    many = np.array([len(_passages(t)) for t in texts], np.int64)
    ends = np.cumsum(many + width - 1)
    firsts = ends - (many + width - 1)  # the first stretch of STRIDE words of each text; a text ends in width - 1 that start no passage
    inside = [np.flatnonzero(t < len(index.vocabulary)) for t in texts]
    stretch = np.concatenate([f + p // STRIDE for f, p in zip(firsts, inside)])
    word = np.concatenate([t[p] for t, p in zip(texts, inside)])
    doc = np.repeat(np.arange(len(texts)), many + width - 1)
    place, item, found = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.float32)]
    for low in range(0, int(ends[-1]), PASSAGES_AT_ONCE):
        high = min(low + PASSAGES_AT_ONCE, int(ends[-1]))
        a, b = np.searchsorted(stretch, [low, high + width - 1])
        if a == b:
            continue
        # The known words of a stretch are added up one by one, for all stretches that have as many at once.
        times = np.bincount(stretch[a:b] - low, minlength=high - low + width - 1)
        order = np.argsort(-times, kind="stable")
        begin = (np.cumsum(times) - times + a)[order]
        sums = np.zeros((len(times), index.vectors.shape[1]), np.float32)
        vectors = np.empty_like(sums)
        for k in range(STRIDE):
            full = int((times > k).sum())
            sums[:full] += np.take(index.vectors, word[begin[:full] + k], axis=0, out=vectors[:full], mode="clip")
        vectors[order] = sums
        passages = sum(vectors[k : k + high - low] for k in range(width))
        length = np.linalg.norm(passages, axis=1)
        at = np.flatnonzero((np.arange(low, high) < ends[doc[low:high]] - width + 1) & (length > 0))
        passages = passages[at]
        passages /= np.maximum(length[at], 1e-12)[:, None]
        cosine = (passages @ index.targets.T).ravel()
        near = np.flatnonzero(cosine >= COSINE)
        row, target = np.divmod(near, len(index.targets))
        place.append(low + at[row])
        item.append(index.owners[target])
        found.append(cosine[near])
    place, item, cosine = (np.concatenate(x) for x in (place, item, found))
    return doc[place], (place - firsts[doc[place]]) * STRIDE, item, cosine


def candidates(texts: list[np.ndarray], index: Index) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """For each text, as numbers of words, with candidates: its place in texts; starts of passages, items (as places) and cosines, one for each pair."""
    doc, start, item, cosine = _found(texts, index)
    cuts = np.searchsorted(doc, np.arange(len(texts) + 1))
    for d in np.flatnonzero(np.diff(cuts)):
        part = slice(cuts[d], cuts[d + 1])
        yield int(d), start[part], item[part], cosine[part]


class Places:
    """Where each word stands in each item of at most BITS words, as bits, for many subsequences at once."""

    def __init__(self, index: Index) -> None:
        self.many, self.items = len(index.vocabulary) + 1, index.items
        self.size = np.array([len(own) for _, own, _ in index.items], np.int64)
        self.some = max(1, CELLS // self.many)  # items in a table at once
        self.last: tuple[int, np.ndarray] | None = None

    def _table(self, block: int) -> np.ndarray:
        if self.last is None or self.last[0] != block:
            own = self.items[block * self.some : (block + 1) * self.some]
            bits = np.zeros((len(own), self.many), np.uint64)
            for k, (_, words_, _) in enumerate(own):
                for at, w in enumerate(words_[:BITS]):
                    bits[k, w] |= np.uint64(1 << at)
            self.last = block, bits
        return self.last[1]

    def common(self, item: np.ndarray, words_: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """Length of the longest common subsequence of each item (as place, none over BITS words) and words_[low:high], bit-parallel over the items."""
        out = np.zeros(len(item), np.int64)
        order = np.lexsort((high - low, item // self.some))  # of like length, so that few steps are idle
        cuts = np.flatnonzero(np.diff(item[order] // self.some)) + 1
        for own in np.split(order, cuts) if len(order) else ():
            table, longest = self._table(int(item[own[0]] // self.some)), int((high - low)[own].max())
            step = max(1, CELLS // max(1, longest))
            for first in range(0, len(own), step):
                mine = own[first : first + step]
                steps = np.arange(int((high - low)[mine].max()))[:, None]
                at = low[mine] + steps
                word = np.where(at < high[mine], words_[np.minimum(at, len(words_) - 1)], self.many - 1)
                masks = table[item[mine] % self.some, word]
                row = np.full(len(mine), ~np.uint64(0))
                for mask in masks:
                    hit = row & mask
                    row = (row + hit) | (row ^ hit)
                full = ~np.uint64(0) >> (64 - self.size[item[mine]]).astype(np.uint64)
                out[mine] = self.size[item[mine]] - np.bitwise_count(row & full)
        return out


def _judged(texts: list[np.ndarray], index: Index, places: Places | None = None) -> list[tuple[int | None, float, float, bool]]:
    """Of each text the best item, by whether it is found, subsequence, cosine and smaller id: id, cosine, subsequence, found."""
    out: list[tuple[int | None, float, float, bool]] = [(None, 0.0, 0.0, False)] * len(texts)
    if not texts:
        return out
    places = places or Places(index)
    doc, start, item, cosine = _found(texts, index)
    order = np.lexsort((start, item, doc))
    doc, start, item, cosine = doc[order], start[order], item[order], cosine[order]
    pair = np.flatnonzero((np.diff(doc, prepend=-1) != 0) | (np.diff(item, prepend=-1) != 0))
    if not len(pair):
        return out
    whose, which, nearest = doc[pair], item[pair], np.maximum.reduceat(cosine, pair)
    ratio, right = np.zeros(len(pair)), np.zeros(len(pair), bool)
    size = places.size[item]
    # Candidate passages of a pair within an item's length are read together; see _verified.
    new = np.diff(start, prepend=0) > np.maximum(PASSAGE, size)
    new[pair] = True
    group = np.flatnonzero(new)
    first, last, size = start[group], start[np.append(group[1:], len(start)) - 1], size[group]
    of = np.searchsorted(pair, group, side="right") - 1
    margin = 3 * np.maximum(PASSAGE, size) // 2
    regions = np.maximum(1, -(-(last - first) // margin))
    of, margin, first = (np.repeat(x, regions) for x in (of, margin, first))
    low = first - margin + margin * (np.arange(len(of)) - np.repeat(np.cumsum(regions) - regions, regions))
    ends = np.cumsum([len(t) for t in texts])
    begins = ends - [len(t) for t in texts]
    high = np.minimum(begins[whose[of]] + low + PASSAGE + 2 * margin, ends[whose[of]])
    low = begins[whose[of]] + np.maximum(low, 0)
    words_ = np.concatenate(texts)
    short = np.flatnonzero(places.size[which[of]] <= BITS)
    part = places.common(which[of[short]], words_, low[short], high[short]) / places.size[which[of[short]]]
    np.maximum.at(ratio, of[short], part)
    right[of[short[part >= SUBSEQUENCE]]] = True
    for k in short[(part >= WITH_ANSWER) & (part < SUBSEQUENCE)].tolist():
        if not right[of[k]]:
            _, own, answer = index.items[which[of[k]]]
            right[of[k]] = _answered(own, answer, words_[low[k] : high[k]])
    for k in np.flatnonzero(places.size[which] > BITS).tolist():
        mine = slice(pair[k], pair[k + 1] if k + 1 < len(pair) else None)
        ratio[k], right[k] = _verified(texts[whose[k]], np.unique(start[mine]), *index.items[which[k]][1:])
    ids = np.array([index.items[k][0] for k in which.tolist()], np.int64)
    order = np.lexsort((-ids, nearest, ratio, right, whose))
    for k in order[np.append(np.diff(whose[order]) != 0, True)].tolist():
        out[whose[k]] = (int(ids[k]), float(nearest[k]), float(ratio[k]), bool(right[k]))
    return out


def _answered(own: list[int], answer: list[int], region: np.ndarray) -> bool:
    """Whether the answer part of an item stands in a stretch too, and the item's words there lie close together."""
    text = region.tolist()
    return common_subsequence(answer, text) >= ANSWER * len(answer) and _dense(own, text)


def _verified(at: np.ndarray, places: np.ndarray, own: list[int], answer: list[int]) -> tuple[float, bool]:
    """The largest share of an item's words in order around its candidate passages, and whether that makes it found.

    Neighbouring passages are read in overlapping stretches, so that a run of them counts no words from far apart together.
    Stretches whose words, in any order, are too few to find the item or to exceed the largest share are left out.
    """
    ratio, right = 0.0, False
    times = Counter(own)
    margin = 3 * max(PASSAGE, len(own)) // 2
    for first, last in _joined(places, len(own)):
        for low in range(first - margin, max(first - margin, last - 2 * margin) + margin, margin):
            region = at[max(0, low) : low + PASSAGE + 2 * margin]
            most = sum([times[w] for w in set(region.tolist())]) / len(own)
            if most < ratio and (right or most < WITH_ANSWER):
                continue
            part = common_subsequence(own, region.tolist()) / len(own)
            ratio, right = max(ratio, part), right or part >= SUBSEQUENCE or (part >= WITH_ANSWER and _answered(own, answer, region))
    return ratio, right


def _joined(places: np.ndarray, length: int) -> list[tuple[int, int]]:
    """First and last start of each group of candidate passages that lie within an item's length."""
    out, far = [], max(PASSAGE, length)
    first = last = None
    for place in places.tolist():
        if first is None or place - last > far:
            if first is not None:
                out.append((first, last))
            first = place
        last = place
    return [*out, (first, last)]


def _dense(own: list[int], region: list[int]) -> bool:
    """Whether half of the item's words lie in order in a stretch of one and a half times its length."""
    size = len(own) + len(own) // 2 + 1
    step = max(1, len(own) // 4)
    return any(common_subsequence(own, region[k : k + size]) >= WITH_ANSWER * len(own) for k in range(0, max(1, len(region) - size + step), step))


def _verdicts(docs: DataFrame, benchmark: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """contaminated() with _mark, what tells the row's text from others, pinned."""
    text = F.col(f"`{text_col}`").cast("string")
    own = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), text_mark(text).alias("_mark"), text.alias("text"))
    listed = benchmark.where("item_id is not null and text is not null").select("item_id", "text")
    out, blocks, after = None, 0, None
    with small_batches(docs.sparkSession), spread_files(docs.sparkSession):
        give_back()
        while block := (listed if after is None else listed.where(F.col("item_id") > after)).orderBy("item_id", "text").limit(BLOCK).collect():
            full, after = len(block) == BLOCK, block[-1]["item_id"]
            block += [r for r in (listed.where(F.col("item_id") == after).collect() if full else []) if r not in block]
            items = [(r["item_id"], r["text"]) for r in block]
            if vocabulary := vocabulary_of(items):
                scratch = Scratch(docs.sparkSession)
                numbers = scratch.keep(numbered(own, vocabulary))
                part = pin(search(numbers, fit(numbers, items, vocabulary)))
                scratch.drop()
                out, blocks = part if out is None else out.unionByName(part), blocks + 1
            if not full:
                break
    if out is None:
        return own.select("doc_id", "_mark", F.lit(None).cast("long").alias("item_id"), F.lit(0.0).alias("cosine"), F.lit(0.0).alias("subsequence"), F.lit(False).alias("contaminated"))
    if blocks == 1:
        return out
    order = F.struct("contaminated", "subsequence", "cosine", -F.col("item_id"))
    best = out.groupBy("doc_id", "_mark").agg(F.max_by(F.struct("item_id", "cosine", "subsequence", "contaminated"), order).alias("b"), (F.count("*") / blocks).cast("int").alias("n"))
    return best.select("doc_id", "_mark", F.explode(F.array_repeat("b", F.col("n"))).alias("b")).select("doc_id", "_mark", "b.*")


def contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, item_id (best candidate or null), cosine, subsequence (share of its words), contaminated.

    benchmark: (item_id, text); its items are taken BLOCK at a time, each block in a pass over docs, and the best verdict of a
    row over the blocks is returned, so the number of blocks changes no result but the space fitted on each. Items without words
    or id find nothing; items that repeat an id are searched for each. Null texts are empty and clean. Ids may be null or
    repeat: each row is judged by its own text. Other columns are not read. An empty table gives an empty result.
    """
    return _verdicts(docs, benchmark, id_col, text_col).drop("_mark")


def decontaminate(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without the contaminated rows, each judged by its own text, also where its id is null or repeats."""
    gone = pin(_verdicts(docs, benchmark, id_col, text_col).where("contaminated").select("doc_id", "_mark").distinct())
    return without(docs, [F.col(f"`{id_col}`").cast("long"), text_mark(F.col(f"`{text_col}`"))], gone)
