"""Near-duplicate detection by Order MinHash.

Shingles of five words are labelled with their occurrence number; each sketch takes the few of smallest hash and keeps their
order in the text, so that it agrees with a chance that follows edit similarity. Documents that share a sketch are compared
by a banded alignment of their shingles, and links are joined to classes.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, StructType

from siteshard.llm.common import CACHE_BYTES, Scratch, one_each, perhaps, pin, small_batches, text_mark, values, without, worker_cache

Keep = Callable[[DataFrame], DataFrame]

WORDS, SIMILARITY = 5, 0.8
#: Sketches per document, shingles per sketch: two long texts of similarity 0.8 in the same order share none of them with a chance of 0.893 ** 100, 12 in a million.
SKETCHES, TAKEN = 100, 10
#: Texts of at most so many labelled shingles are found by single shingles, without chance, and not by sketches.
SHORT = 50
#: Bytes that a word remembered takes beside its letters, longest word that is remembered.
ENTRY, LONG_WORD = 200, 64
_MULTIPLIERS = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], np.uint64)
_SEEDS = (np.arange(1, SKETCHES + 1, dtype=np.uint64) * np.uint64(0xE7037ED1A0B428DB))[:, None]
_SPREAD = _SEEDS ^ (_SEEDS >> np.uint64(32))
#: Shingles of a text that are ranked for a sketch, about; hashes made at a time; texts whose sketches are made together.
RANKED, HASHED, TOGETHER = 30, 100_000, 64


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64 bits that spreads them (the finaliser of a public hash function)."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(29))


def word_hashes(text: str, known: dict[str, int]) -> np.ndarray:
    """Hashes of the words: lower case, without signs at their ends; what has no letter or digit is no word."""
    chunks = text.split()
    try:
        got = [known[c] for c in chunks]
    except KeyError:
        import xxhash

        if len(known) * ENTRY > CACHE_BYTES:
            known.clear()
        got = []
        for c in chunks:
            own = known.get(c)
            if own is None:
                word = c.lower()
                first, last = 0, len(word)
                while first < last and not word[first].isalnum():
                    first += 1
                while last > first and not word[last - 1].isalnum():
                    last -= 1
                own = (xxhash.xxh64_intdigest(word[first:last].encode("utf-8", "replace")) or 1) if first < last else 0
                if len(c) <= LONG_WORD:
                    known[c] = own
            got.append(own)
    out = np.array(got, np.uint64)
    return out[out != 0]


def shingles(words: np.ndarray) -> np.ndarray:
    """Hash of each run of five words, in order; a text of one to four words has one shingle of them all."""
    if not len(words):
        return np.zeros(0, np.uint64)
    size = min(WORDS, len(words))
    many = len(words) - size + 1
    total = np.full(many, size, np.uint64)
    for k in range(size):
        total += mix(words[k : k + many] * _MULTIPLIERS[k])
    return mix(total)


def labelled(found: np.ndarray) -> np.ndarray:
    """Shingles made distinct by their occurrence number, in text order: the first of a kind as it is, each further one mixed with its number."""
    order = np.argsort(found, kind="stable")
    ranked = found[order]
    new = np.empty(len(found), bool)
    new[:1] = True
    np.not_equal(ranked[1:], ranked[:-1], out=new[1:])
    if new.all():
        return found
    at = np.arange(len(found))
    nth = np.empty(len(found), np.uint64)
    nth[order] = (at - np.maximum.accumulate(np.where(new, at, 0))).astype(np.uint64)
    return np.where(nth > 0, mix(found + nth * np.uint64(0x9FB21C651E98DF25)), found)


def chosen(found: np.ndarray) -> np.ndarray:
    """SKETCHES x TAKEN of more labelled shingles than that: for each sketch those of smallest hash, in text order.

    The hash is mix(shingle * constant ^ seed). Its first shift can be done for shingles and seeds apart, and its last leaves
    the upper 29 bits as they are; they clear most shingles, so that few are hashed to the end and ranked.
    """
    many = len(found)
    own = found * np.uint64(0x9E3779B97F4A7C15)
    own ^= own >> np.uint64(32)
    most = np.uint64((min(RANKED * (1 << 29) // many, 1 << 29) << 35) - 1)
    step = max(1, HASHED // many)  # bounds memory for very long texts
    parts = []
    for first in range(0, SKETCHES, step):
        hashed = own ^ _SPREAD[first : first + step]
        hashed *= np.uint64(0xD6E8FEB86659FD93)
        small = hashed <= most
        times = np.count_nonzero(small, axis=1)
        at = np.flatnonzero(small)
        row = np.repeat(np.arange(len(times)), times)
        value = hashed.ravel()[at]
        value ^= value >> np.uint64(29)
        ranked = np.full((len(times), max(TAKEN, int(times.max()))), ~np.uint64(0))
        ranked.ravel()[np.arange(len(at)) + (np.arange(len(times)) * ranked.shape[1] - np.cumsum(times) + times)[row]] = value
        inside = value <= np.partition(ranked, TAKEN - 1, axis=1)[row, TAKEN - 1]
        if times.min() >= TAKEN and np.count_nonzero(inside) == TAKEN * len(times):
            parts.append(found[(at - row * many)[inside]].reshape(-1, TAKEN))
        else:  # a sketch with too few (some in a million) or equal hashes
            hashed ^= hashed >> np.uint64(29)
            parts.append(found[np.sort(np.argpartition(hashed, TAKEN - 1, axis=1)[:, :TAKEN], axis=1)])
    return np.concatenate(parts)


def sketches(taken: list[np.ndarray]) -> np.ndarray:
    """SKETCHES numbers for each text, a row, from its chosen() shingles."""
    all_ = np.stack(taken)
    total = np.tile(_SEEDS[:, 0], (len(taken), 1))
    for k in range(TAKEN):
        total = mix(total * np.uint64(0xC2B2AE3D27D4EB4F) + all_[:, :, k])
    return total


SIGNATURE = "doc_id long, mark long, same_a long, same_b long, n int, keys array<long>, parts array<long>"


def _lists(rows: list[np.ndarray]) -> pa.ListArray:
    ends = np.concatenate([[0], np.cumsum([len(r) for r in rows])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(rows) if rows else np.zeros(0, np.int64)))


def signatures(docs: DataFrame) -> DataFrame:
    """docs(doc_id, mark, text) to 128 bits of the words in order, the number of labelled shingles, the sketches (none for a text of at most SHORT),
    and the labelled shingles themselves (none for a text too long to be similar to one of SHORT)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        known = worker_cache("near words")
        for batch in batches:
            same, n, parts, long_, taken, made = [], [], [], [], [], []
            for text in values(batch.column("text")):
                words = word_hashes(text or "", known)
                # Texts without words are the same only if they are equal.
                digest = xxhash.xxh128_digest(words.tobytes() if len(words) else b"text " + (text or "").encode("utf-8", "replace"))
                same.append(np.frombuffer(digest, np.int64))
                found = shingles(words)
                found = labelled(found)
                n.append(len(found))
                long_.append(len(found) > SHORT)
                if long_[-1]:
                    taken.append(chosen(found))
                if len(taken) == TOGETHER:
                    made, taken = [*made, *sketches(taken)], []
                parts.append(found.view(np.int64) if SIMILARITY * len(found) <= SHORT else np.zeros(0, np.int64))
            made = iter([*made, *sketches(taken)] if taken else made)
            keys = [next(made).view(np.int64) if sketched else np.zeros(0, np.int64) for sketched in long_]
            pair = np.stack(same) if same else np.zeros((0, 2), np.int64)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("mark"), pa.array(pair[:, 0]), pa.array(pair[:, 1]), pa.array(n, pa.int32()), _lists(keys), _lists(parts)],
                names=["doc_id", "mark", "same_a", "same_b", "n", "keys", "parts"],
            )

    return docs.select("doc_id", "mark", "text").mapInArrow(run, SIGNATURE)


def least_common(n, m):
    """Shingles that texts of n and m must share to be of SIMILARITY."""
    return SIMILARITY / (1 + SIMILARITY) * (n + m) - 1e-9


def compared(a: np.ndarray, b: np.ndarray) -> tuple[float, int]:
    """Similarity by banded alignment of labelled shingles, 0 if it is under SIMILARITY, and the number of common shingles in any order.

    The similarity is common shingles in order over all shingles. Labelled shingles are distinct, so the longest common
    subsequence is the longest rising run of matched places; matches off the diagonal by more than the band are in no
    alignment of SIMILARITY or more, so that leaving them out changes no verdict.
    """
    n, m = len(a), len(b)
    if not n or not m:
        return 0.0, 0
    order = np.argsort(b)
    at = np.minimum(np.searchsorted(b, a, sorter=order), m - 1)
    place = order[at]
    hit = b[place] == a
    common, least = int(hit.sum()), least_common(n, m)
    if common < least:
        return 0.0, common
    hit &= np.abs(place - np.arange(n)) <= max(n, m) - least + 1
    places = place[hit]
    if len(places) < least:
        return 0.0, common
    if np.all(places[1:] > places[:-1]):
        best = len(places)
    else:
        import bisect

        tails: list[int] = []
        for p in places.tolist():
            k = bisect.bisect_left(tails, p)
            tails[k : k + 1] = [p]
        best = len(tails)
    return (best / (n + m - best) if best >= least else 0.0), common


def _with_texts(pairs: DataFrame, texts: DataFrame, keep: Keep) -> DataFrame:
    """pairs (p, q, ..) with left and right, their texts. texts: (_id, text)."""
    wanted = keep(pairs.select(F.col("p").alias("_id")).unionByName(pairs.select(F.col("q").alias("_id"))).distinct())
    texts = perhaps(texts, "_id", wanted)
    return pairs.join(texts.select(F.col("_id").alias("p"), F.col("text").alias("left")), "p").join(texts.select(F.col("_id").alias("q"), F.col("text").alias("right")), "q")


def _each_pair(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The labelled shingles of left and right; a text that comes again at once is read once."""
    known = worker_cache("near words")
    last = (None, None)
    for left, right in zip(values(batch.column("left")), values(batch.column("right"))):
        a = last[1] if left == last[0] else labelled(shingles(word_hashes(left or "", known)))
        last = (left, a)
        yield a, labelled(shingles(word_hashes(right or "", known)))


def linked(pairs: DataFrame, texts: DataFrame, keep: Keep) -> DataFrame:
    """The pairs (p, q, ..), p < q, with sim and common, as compared() gives them, and n and m, the labelled shingles of p and of q."""
    names = pairs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [(*compared(a, b), len(a), len(b)) for a, b in _each_pair(batch)]
            made = [pa.array([g[0] for g in got], pa.float64()), *[pa.array([g[k] for g in got], pa.int32()) for k in (1, 2, 3)]]
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], *made], names=[*names, "sim", "common", "n", "m"])

    schema = StructType(list(pairs.schema.fields)).add("sim", DoubleType()).add("common", IntegerType()).add("n", IntegerType()).add("m", IntegerType())
    return _with_texts(pairs, texts, keep).select(*names, "left", "right").mapInArrow(run, schema)


def beyond(rows: DataFrame, texts: DataFrame, keep: Keep) -> DataFrame:
    """rows (rep, leader) to (rep, leader, token): the labelled shingles of rep that its leader has not; a token stands for a shingle and the leader."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for leader, rep, (a, b) in zip(batch.column("p").to_pylist(), batch.column("q").to_pylist(), _each_pair(batch)):
                own = mix(b[~np.isin(b, a)] ^ mix(np.array([leader], np.int64).view(np.uint64)))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(own), rep, np.int64)), pa.array(np.full(len(own), leader, np.int64)), pa.array(own.view(np.int64))], names=["rep", "leader", "token"])

    held = _with_texts(rows.select(F.col("leader").alias("p"), F.col("rep").alias("q")), texts, keep)
    return held.select("p", "q", "left", "right").mapInArrow(run, "rep long, leader long, token long")


#: Members of a bucket, beside its leading open one, that each open member of it is compared with in the second round.
PARTNERS = 3


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for more in parts[1:]:
        out = out.unionByName(more)
    return out


def _near(pairs: DataFrame) -> DataFrame:
    return pairs.where(F.col("sim") >= SIMILARITY).select("p", "q")


def _verified(beside: DataFrame, texts: DataFrame, keep: Keep) -> DataFrame | None:
    """The pairs (p, rep) of beside as (p, q), p < q, with what linked() gives and leads: 1 if p was beside's p, 2 if q was, 3 if both were; none if there are no pairs."""
    leads = F.bit_or(F.when(F.col("p") < F.col("rep"), 1).otherwise(2)).alias("leads")
    pairs = keep(beside.where("rep <> p").groupBy(F.least("p", "rep").alias("p"), F.greatest("p", "rep").alias("q")).agg(leads))
    return None if pairs.isEmpty() else keep(linked(pairs, texts, keep))


def links(reps: DataFrame, texts_of: Callable[[DataFrame], DataFrame], keep: Keep) -> DataFrame:
    """Links (p, q) that join all that similar members of buckets join, but not each such pair: those of joined(), as stars."""
    return _stars(joined(reps, texts_of, keep))


def joined(reps: DataFrame, texts_of: Callable[[DataFrame], DataFrame], keep: Keep) -> DataFrame:
    """reps(rep, n, keys), kept, one row per distinct text: (id, root) of all texts but the smallest of each class that similar members of buckets make.

    texts_of: from rows (_id) to their texts (_id, text), kept.

    The members of a bucket are compared with its leader, the one that shares most sketches with others (of a group of copies,
    that nearest its source). Who is not joined to it is open; open members are compared with a leader among themselves and
    some other members. Then all pairs with an open member are found that can be similar at all (see reachable()), and
    compared. No bucket is paired with itself and none is capped.
    """
    all_ = reps.select(F.explode("keys").alias("key"), "rep")
    if "parts" in reps.columns:
        all_ = all_.unionByName(keep(rare_keys(reps, keep)))
    shared = keep(all_.groupBy("key").agg(F.count("*").alias("n")).where("n > 1"))
    none = reps.select(F.col("rep").alias("id"), F.col("rep").alias("root")).where("false")
    # Kept tables, so that both sides of a join are plain exchanges and a hot bucket can be split.
    members = keep(all_.join(shared, "key"))
    if members.isEmpty():
        return none
    weight = keep(members.groupBy("rep").agg(F.sum("n").alias("w")))
    members = keep(members.join(weight, "rep").select("key", "rep", F.struct("w", -F.col("rep")).alias("rank")))
    held = texts_of(weight.select(F.col("rep").alias("_id")))
    leader = F.max_by("rep", "rank").alias("p")
    others = [F.max_by("rep", F.xxhash64(F.lit(k), "rep")).alias(f"p{k}") for k in range(PARTNERS)]
    heads = keep(members.groupBy("key").agg(leader, *others))
    leaders = heads.select("key", "p")
    first = _verified(members.join(leaders, "key"), held, keep)
    if first is None:
        return none
    roots = components(_near(first), keep)
    marked = keep(members.join(roots.withColumnRenamed("id", "rep"), "rep", "left").select("key", "rep", "rank", F.coalesce("root", "rep").alias("root")))
    led = keep(leaders.join(roots.withColumnRenamed("id", "p"), "p", "left").select("key", F.coalesce("root", "p").alias("led")))
    open_ = keep(marked.join(led, "key").where("root <> led").select("key", "rep", "rank"))
    if not open_.isEmpty():
        partners = heads.select("key", F.explode(F.array_distinct(F.array(*[f"p{k}" for k in range(PARTNERS)]))).alias("p"))
        beside = _union([open_.join(keep(open_.groupBy("key").agg(leader)), "key").select("p", "rep"), open_.join(partners, "key").select("p", "rep")])
        if (pairs := _verified(beside, held, keep)) is not None:
            roots = merged(roots, _near(pairs), keep)
        pairs = reachable(roots, first, held, keep)
        if not pairs.isEmpty():
            roots = merged(roots, _near(keep(linked(pairs, held, keep))), keep)
    return roots


def merged(roots: DataFrame, near: DataFrame, keep: Keep) -> DataFrame:
    """The classes roots (id, root) with those joined that links near (p, q) lie between; only the links between classes go through components()."""
    of = lambda c: roots.select(F.col("id").alias(c), F.col("root").alias(f"{c}_root"))
    between = near.join(of("p"), "p", "left").join(of("q"), "q", "left").select(F.coalesce("p_root", "p").alias("p"), F.coalesce("q_root", "q").alias("q"))
    moved = components(between, keep)
    own = roots.join(moved.select(F.col("id").alias("root"), F.col("root").alias("now")), "root", "left").select("id", F.coalesce("now", "root").alias("root"))
    return keep(own.unionByName(moved))


def _stars(roots: DataFrame) -> DataFrame:
    return roots.where("id <> root").select(F.col("root").alias("p"), F.col("id").alias("q"))


def reachable(roots: DataFrame, first: DataFrame, texts: DataFrame, keep: Keep) -> DataFrame:
    """Pairs (p, q), p < q, kept, of different classes and one leader that may be similar: no pair of a bucket that is similar is left out, but those that links join.

    first: the pairs of members and leaders, as _verified() gives them.

    Two texts of n and m shingles need c = least_common(n, m) common ones, of which the leader has at most min(a, b), a and b
    being what each has in common with the leader. So they either have min(a, b) >= c, or share shingles that the leader has
    not, at least c - min(a, b). As in a prefix join, rare ones first, one of the first of each must then be the same.
    """
    # What is known of a text and its leader: n, common shingles, class, and whether it is the leader's.
    led_by = lambda who, p, q, n: first.where(F.col("leads").bitwiseAND(who) > 0).select(F.col(p).alias("leader"), F.col(q).alias("rep"), "common", F.col(n).alias("n"))
    known = led_by(1, "p", "q", "m").unionByName(led_by(2, "q", "p", "n"))
    rooted = known.join(roots.withColumnRenamed("id", "rep"), "rep", "left").withColumn("root", F.coalesce("root", "rep"))
    rooted = keep(rooted.join(roots.select(F.col("id").alias("leader"), F.col("root").alias("led")), "leader", "left").withColumn("open", F.col("root") != F.coalesce("led", "leader")).drop("led"))
    # Of a leader: its shortest text, and the most that an open one has in common with it.
    bounds = keep(rooted.groupBy("leader").agg(F.min("n").alias("shortest"), F.max(F.when(F.col("open"), F.col("common"))).alias("most")).where("most is not null"))
    rows = keep(rooted.join(bounds, "leader"))
    share = SIMILARITY / (1 + SIMILARITY)
    # The longest partner that min(a, b) >= c leaves to an open text must not be shorter than the shortest there is.
    alone = rows.where(F.col("common") >= share * (F.col("n") + F.greatest(F.col("shortest"), SIMILARITY * F.col("n"))) - 1e-6)
    one, two = alone.where("open").alias("a"), alone.alias("b")
    met = F.expr(f"a.leader = b.leader and a.root <> b.root and least(a.common, b.common) >= {share} * (a.n + b.n) - 1e-6")
    pairs = [one.join(two, met).select(F.least("a.rep", "b.rep").alias("p"), F.greatest("a.rep", "b.rep").alias("q"))]
    # Shingles that are shared beside the leader's; those of one text alone stand before all others in the order.
    lacking = F.ceil(share * (F.col("n") + F.greatest(F.col("shortest"), SIMILARITY * F.col("n"))) - F.when(F.col("open"), F.col("common")).otherwise(F.least("common", "most")) - 1e-6)
    rows = rows.withColumn("least", F.greatest(lacking, F.lit(1)).cast("int"))
    useful = keep(rows.where(F.col("least") <= F.col("n") - F.col("common")))
    tokens = keep(beyond(useful.select("rep", "leader"), texts, keep))
    often = keep(tokens.groupBy("token").agg(F.count("*").alias("times")).where("times > 1"))
    if not often.isEmpty():
        shared = perhaps(tokens, "token", often.select("token")).join(often, "token")
        lists = shared.groupBy("leader", "rep").agg(F.sort_array(F.collect_list(F.struct("times", "token"))).alias("all"))  # of one text
        ready = keep(lists.join(useful, ["leader", "rep"]).where(F.size("all") >= F.col("least")).select("rep", "root", "open", F.explode(F.slice("all", F.lit(1), F.size("all") - F.col("least") + 1)).alias("x")).select("rep", "root", "open", "x.token"))
        one, two = ready.where("open").alias("a"), ready.alias("b")
        pairs.append(one.join(two, F.expr("a.token = b.token and a.root <> b.root")).select(F.least("a.rep", "b.rep").alias("p"), F.greatest("a.rep", "b.rep").alias("q")))
    return keep(_union(pairs).distinct())


def components(edges: DataFrame, keep: Keep) -> DataFrame:
    """(id, root) for each id in edges (p, q) but the smallest of its component, which is root. Alternating large and small stars.

    Edges may repeat. They are stars around smallest ids, and all is done, when each id has only greater neighbours or a single
    smaller one; the least and greatest neighbours show that before a round is made, as the round needs the least ones anyway.
    """
    now = keep(edges.select(F.greatest("p", "q").alias("u"), F.least("p", "q").alias("v")).where("u > v"))
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = keep(both.groupBy("u").agg(F.min("v").alias("m"), F.max("v").alias("most")))
        if least.where("m < u and m < most").isEmpty():
            return least.where("m < u").select(F.col("u").alias("id"), F.col("m").alias("root"))
        large = keep(both.join(least.select("u", F.least("u", "m").alias("m")), "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")))
        least = keep(large.groupBy("u").agg(F.min("v").alias("m")))
        small = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        now = keep(small.unionByName(least.select("u", F.col("m").alias("v"))).where("u > v").distinct())


def rare_keys(reps: DataFrame, keep: Keep) -> DataFrame:
    """reps(rep, n, parts): (key, rep), of each short text its rarest shingles.

    Two texts of similarity 0.8 share at least four fifths of the shingles of each. So, in any one order of all shingles, they
    share one of the first n - ceil(0.8 n) + 1 of each. Rare ones come first, so that common lines put few texts together.
    """
    one = keep(reps.where(F.size("parts") > 0).select("rep", "n", F.explode("parts").alias("part")))
    often = keep(one.groupBy("part").agg(F.count("*").alias("times")))
    ranked = one.join(often, "part").groupBy("rep", "n").agg(F.sort_array(F.collect_list(F.struct("times", "part"))).alias("all"))  # a list of at most SHORT / SIMILARITY
    first = ranked.select("rep", F.explode(F.slice("all", F.lit(1), F.expr("cast(n - (4 * n + 4) div 5 + 1 as int)"))).alias("x"))
    return first.where("x.times > 1").select(F.xxhash64(F.lit("part"), "x.part").alias("key"), "rep")


def _classes(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """near_classes() with mark, what tells the row's text from others, pinned."""
    text = F.col(f"`{text_col}`").cast("string")
    own = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), text_mark(text).alias("mark"), text.alias("text"))
    scratch = Scratch(docs.sparkSession)
    with small_batches(docs.sparkSession):
        try:
            return _classed(own, scratch.keep)
        finally:
            scratch.drop()


def _classed(own: DataFrame, keep: Keep) -> DataFrame:
    # A row's number stands for it from here on, as ids may be null or repeat; it is written, so it does not change.
    marks = keep(signatures(own).withColumn("row", F.monotonically_increasing_id()))
    same = ["same_a", "same_b"]
    first = F.min(F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", "mark", "row")).alias("one")
    groups = keep(marks.groupBy(*same).agg(first, F.count("*").alias("size")).select(*same, F.col("one.row").alias("rep"), "one", "size"))
    reps = keep(marks.join(groups.select(F.col("rep").alias("row")), "row", "left_semi").select(F.col("row").alias("rep"), "n", "keys", "parts"))
    roots = joined(reps, _texts_of(own, groups, keep), keep)
    rooted = keep(groups.join(roots.withColumnRenamed("id", "rep"), "rep", "left").withColumn("root", F.coalesce("root", "rep")))
    stays = keep(rooted.groupBy("root").agg(F.min("one").alias("stay"), F.sum("size").alias("class_size")))
    ready = keep(rooted.join(stays, "root").select(*same, F.col("stay.doc_id").alias("class_id"), F.col("stay.mark").alias("stay"), "class_size"))
    out = marks.join(ready, same)
    return pin(out.select("doc_id", "mark", "class_id", "class_size", (F.col("doc_id").eqNullSafe(F.col("class_id")) & (F.col("mark") == F.col("stay"))).alias("kept")))


def _texts_of(own: DataFrame, groups: DataFrame, keep: Keep) -> Callable[[DataFrame], DataFrame]:
    """A function from representatives wanted (_id) to their texts (_id, text), kept."""
    named = groups.select(F.col("rep").alias("_id"), F.col("one.doc_id").alias("_doc"), F.col("one.mark").alias("_mark"))

    def fetch(wanted: DataFrame) -> DataFrame:
        who = keep(named.join(wanted, "_id", "left_semi"))
        texts = perhaps(own, "mark", who.select("_mark"))
        got = keep(texts.join(who, F.col("doc_id").eqNullSafe(F.col("_doc")) & (F.col("mark") == F.col("_mark"))).select("_id", "text"))
        return got if got.count() == who.count() else keep(got.dropDuplicates(["_id"]))  # rows that repeat id and text

    return fetch


def near_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, class_id (smallest doc_id of the class, null if none has one), class_size (rows), kept.

    Texts with the same words are one class before any search, so copies cost one row each. A null text is empty; texts
    without words are alike only if equal, those of under five words only if their words are the same. Ids may be null or
    repeat with other texts: each row goes by its own text, and of a class the row of smallest id (nulls last, then by a hash
    of the text) stays; rows that repeat both are judged alike. Columns of docs beside the two named are not read. An empty
    table gives an empty result.
    """
    return _classes(docs, id_col, text_col).drop("mark")


def near_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with one row of each class, that of the smallest id (see near_classes); of rows that repeat id and text any one.

    Texts shuffle only for rows that a filter cannot clear.
    """
    classes = _classes(docs, id_col, text_col)
    gone = pin(classes.where("not kept").select("doc_id", "mark").distinct())
    repeated = pin(classes.where("kept and class_size > 1").groupBy("doc_id", "mark").agg(F.count("*").alias("n")).where("n > 1").drop("n"))
    keys = [F.col(f"`{id_col}`").cast("long"), text_mark(F.col(f"`{text_col}`"))]
    return one_each(without(docs, keys, gone), keys, repeated)
