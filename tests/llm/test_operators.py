"""Each operator against a brute-force version on small documents with nulls, empties, ties, repeats and clashing columns."""

import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from siteshard.llm import decontaminate, exact_dedup, line_dedup, near_dedup, packing, quality, repeated_bytes, token_counts, url_filter
from siteshard.llm.chat_format import collapse_and_render
from siteshard.llm.common import bloom, bloom_slots, one_each, perhaps, pin, small_batches, without
from siteshard.llm.registry import ORACLE_SQL, QUERIES, tokenizer_file

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon".split()


def frame(spark, texts, ids=None):
    """Documents with columns whose names operators use inside."""
    rows = [(i, t, "x", 1, [1]) for i, t in zip(ids or range(len(texts)), texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, kept string, rank int, keys array<int>").repartition(3)


def sentence(draw, n):
    return " ".join(draw.choice(WORDS) + str(draw.randint(0, 40)) for _ in range(n))


@pytest.mark.parametrize("name", list(ORACLE_SQL))
def test_query_equals_its_sql(name, compare):
    compare(QUERIES[name], ORACLE_SQL[name], "sf0.01")


def test_bloom_filter_loses_nothing(spark):
    rows = spark.range(3000).withColumnRenamed("id", "k")
    keys = pin(spark.createDataFrame([(k,) for k in range(0, 3000, 7)] + [(None,)], "k long"))
    near = {r["k"] for r in perhaps(rows, "k", keys).collect()}
    assert set(range(0, 3000, 7)) <= near and len(near) < 600
    left = [r["k"] for r in without(rows.unionByName(spark.createDataFrame([(None,)], "k long")), [F.col("k")], keys).collect()]
    assert sorted(left) == sorted(set(range(3000)) - set(range(0, 3000, 7)))
    twice = rows.unionByName(rows)
    assert sorted(r["k"] for r in one_each(twice, [F.col("k")], pin(rows.where("k < 5"))).collect()) == sorted([*range(3000), *range(5, 3000)])
    assert bloom(rows.selectExpr("k as slot").where("false")).count() == 0 and bloom_slots is not None


def test_exact_dedup(spark):
    texts = ["Same Text", "same text", None, "", "ÄPFEL", "äpfel", "SAME TEXT", "x" * 50_000, "alone"]
    got = {r["doc_id"]: r for r in exact_dedup.exact_groups(frame(spark, texts)).collect()}
    assert [got[k]["keep_id"] for k in range(9)] == [6, 6, 3, 3, 4, 5, 6, 7, 8]
    assert [got[k]["group_size"] for k in (0, 2, 4, 8)] == [3, 2, 1, 1] and [k for k in got if got[k]["kept"]] and {k for k in got if got[k]["kept"]} == {3, 4, 5, 6, 7, 8}
    assert got[4]["text_sha256"] == hashlib.sha256("Äpfel".encode()).hexdigest()
    kept = exact_dedup.exact_dedup(frame(spark, texts))
    assert kept.columns == frame(spark, texts).columns and {r["doc_id"] for r in kept.collect()} == {3, 4, 5, 6, 7, 8}
    empty = frame(spark, texts).where("false")
    assert exact_dedup.exact_groups(empty).count() == 0 and exact_dedup.exact_dedup(empty).count() == 0
    odd = spark.createDataFrame([(None, "a"), (None, "a"), (1, "a"), (2, "b"), (2, "b")], "doc_id long, text string")
    assert sorted((str(r["doc_id"]), r["keep_id"], r["group_size"], r["kept"]) for r in exact_dedup.exact_groups(odd).collect()) == [("1", 1, 3, True), ("2", 2, 2, True), ("2", 2, 2, True), ("None", 1, 3, False), ("None", 1, 3, False)]


def test_quality(spark):
    draw = random.Random(1)
    good = [sentence(draw, 60) for _ in range(120)]
    bad = [" ".join(w + draw.choice(["***", "%%%"]) for w in sentence(draw, 60).split()) for _ in range(60)] + [" ".join(["Word"] * 80) for _ in range(10)]
    docs = frame(spark, good + bad + [None, "", "z" * 100_000])
    labels = spark.createDataFrame([(k, int(k < 120)) for k in range(190)] + [(5, None), (None, 1)], "doc_id long, quality int")
    got = {r["doc_id"]: r for r in quality.classify(docs, labels).collect()}
    assert len(got) == 193 and all(0 <= r["score"] <= 1 for r in got.values())
    held = [k for k in range(190) if got[k]["held_out"]]
    assert held == [k for k in range(190) if zlib.crc32(str(k).encode()) % 5 == 0]
    assert sum(got[k]["predicted"] == (k < 120) for k in held) >= 0.95 * len(held)
    assert quality.classify(docs.where("false"), labels).count() == 0
    assert {r["score"] for r in quality.classify(docs, labels.where("false")).collect()} == {0.5}
    kept = quality.good_documents(docs, labels)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {k for k in got if got[k]["predicted"]}


def test_token_counts_equal_the_tokenizer(spark):
    from tokenizers import Tokenizer, models, pre_tokenizers

    path = tokenizer_file("piece_bpe_32k.model")
    vocabulary = token_counts.zipf_vocabulary(path)
    reference = Tokenizer(models.Unigram(vocabulary, unk_id=0, byte_fallback=True))
    reference.pre_tokenizer = pre_tokenizers.Metaspace(replacement="▁", prepend_scheme="always", split=True)
    draw = random.Random(4)
    texts = ["", " ", " a", "a  b ", "▁x  ▁y", "日本語 ☃☃ <unk> </s> <0x0A>", "a\n\nb\tc", "a" * 5000, "émile ÀÉ"] + ["".join(draw.choice("abcde fghi\n▁é☃1") for _ in range(draw.randint(0, 80))) for _ in range(300)]
    got = {r["doc_id"]: r["n_tokens"] for r in token_counts.count_tokens(frame(spark, [*texts, None]), path).collect()}
    assert [got[k] for k in range(len(texts))] == [len(reference.encode(t).ids) for t in texts] and got[len(texts)] == 0
    tie = token_counts.Counter([("<unk>", 0.0), ("▁", -1.0), ("a", -1.0), ("aa", -2.0), ("▁aa", -3.0)])
    small = Tokenizer(models.Unigram([("<unk>", 0.0), ("▁", -1.0), ("a", -1.0), ("aa", -2.0), ("▁aa", -3.0)], unk_id=0))
    small.pre_tokenizer = reference.pre_tokenizer
    assert [tie.text(t)[0] for t in ("aa", "aaa", "aaaa")] == [len(small.encode(t).ids) for t in ("aa", "aaa", "aaaa")]


def test_line_dedup_edges(spark):
    texts = ["a\nb\nc\nd", "x\na\nb\nc\nd\ny", None, "", "a\nb", "q\nq\nq\nq\nq"]
    got = {r["doc_id"]: (r["text"], r["n_lines"], r["n_removed"]) for r in line_dedup.dedup_lines(frame(spark, texts)).collect()}
    assert got == {0: ("a\nb\nc\nd", 4, 0), 1: ("x\ny", 6, 4), 2: ("", 1, 0), 3: ("", 1, 0), 4: ("a\nb", 2, 0), 5: ("q", 5, 4)}
    assert line_dedup.dedup_lines(frame(spark, texts).where("false")).count() == 0


def test_chat_format(spark):
    turn = lambda c, *texts: [(c, k, "user" if k % 2 == 0 else "assistant", t) for k, t in enumerate(texts)]
    rows = [*turn(1, "a"), *turn(2, "a", "b"), *turn(3, "a", "b", "c"), *turn(4, "a", "b", "c"), *turn(5, "a", "x"), *turn(6, None, ""), (None, None, None, "lost")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: (r["n_turns"], r["n_copies"], r["text"]) for r in collapse_and_render(df).collect()}
    assert set(got) == {3, 5, 6, None} and got[3][:2] == (3, 2) and got[5][2] == "<|user|>\na<|end|>\n<|assistant|>\nx<|end|>\n"
    assert got[None] == (1, 1, "<||>\nlost<|end|>\n") and collapse_and_render(df.where("false")).count() == 0


def check_packing(rows, capacity):
    by = {}
    for r in rows:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for places in by.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= capacity
    return len(by)


def test_packing(spark):
    from tokenizers import Tokenizer

    path = tokenizer_file("word_bpe_49k.json")
    draw = random.Random(2)
    texts = [sentence(draw, draw.choice([0, 1, 5, 60, 400])) for _ in range(60)] + [None, "", "DON'T é́ <|endoftext|> ½ Σ", sentence(draw, 9000)]
    reference = Tokenizer.from_file(path)
    rows = packing.pack_documents(frame(spark, texts), path).collect()
    for k, text in enumerate(texts):
        ids = [*reference.encode(text or "", add_special_tokens=False).ids, 0]
        mine = sorted((r for r in rows if r["doc_id"] == k), key=lambda r: r["piece"])
        assert [(r["start"], r["length"], r["ids_crc32"]) for r in mine] == [(s, len(ids[s : s + 2048]), zlib.crc32(np.array(ids[s : s + 2048], "<u4").tobytes())) for s in range(0, len(ids), 2048)]
    assert check_packing(rows, 2048) <= -(-sum(r["length"] for r in rows) // 2048) + 1
    assert packing.pack_documents(frame(spark, texts).where("false"), path).count() == 0


def test_ids_of_any_signs_are_those_of_the_tokenizer():
    """Letters, marks, controls and signs that are newer than Python's tables or than the tokenizer's."""
    from tokenizers import Tokenizer

    file = tokenizer_file("word_bpe_49k.json")
    own = Tokenizer.from_file(file)
    draw = random.Random(3)
    signs = [chr(c) for c in [*range(0x3000), *range(0xA640, 0xAB70), *range(0xFB00, 0xFDFF), *range(0x10400, 0x10500), *range(0x10D40, 0x10D90), *range(0x1F600, 0x1F640)]]
    word = lambda: "".join(draw.choice(signs if draw.random() < 0.4 else "abcXYZ.,'019") for _ in range(draw.randint(1, 8)))
    texts = [" ".join(word() for _ in range(draw.randint(1, 12))) for _ in range(6_000)]
    packing.worker_cache("other")
    assert [np.frombuffer(x, "<u4").tolist() for x in packing.encoder(file)(texts)] == [own.encode(t, add_special_tokens=False).ids for t in texts]
    packing.worker_cache("other")


def test_remembered_chunks_give_the_ids_of_the_tokenizer(monkeypatch):
    """Texts of one call, chunks new, met again, too long to remember, with marks and parts that are chunks themselves; what comes once is not kept."""
    from tokenizers import Tokenizer

    file = tokenizer_file("word_bpe_49k.json")
    own = Tokenizer.from_file(file)
    draw = random.Random(31)
    odd = ["word.", "Word", "word", "it's", "don't.", "'s", "...", "x1,", "1,2", "a--b", "ΣΑΣ", "Σ.", "ÉTÉ.", "e\u0301t\u0301!", "日本。", "z" * 70, "z" * 70 + ".", "\u00a0", "", "a\tb", "<|endoftext|>"]
    for cache in (packing.CACHE_BYTES, 2_000):
        monkeypatch.setattr(packing, "CACHE_BYTES", cache)
        packing.worker_cache(f"other {cache}")  # what is remembered goes
        encode_all = packing.encoder(file)
        for _ in range(3):
            texts = [" ".join(draw.choice(odd + WORDS) for _ in range(draw.randint(0, 40))) for _ in range(60)]
            assert [np.frombuffer(x, "<u4").tolist() for x in encode_all(texts)] == [own.encode(t, add_special_tokens=False).ids for t in texts]
        assert next(iter(encode_all(["onceonly neveragain."])))
        kept = packing.worker_cache(file)["chunks"]
        assert not {"onceonly", "neveragain.", "neveragain", "z" * 70} & set(kept) and all(len(w) <= packing.LONG_CHUNK for w in kept)
    packing.worker_cache("other")


def test_plan_covers_every_count():
    for seed in range(60):
        draw = random.Random(seed)
        capacity = draw.choice([5, 16, 64, 2048])
        histogram = {draw.randint(1, capacity): draw.choice([1, 2, 3, 50, 1000]) for _ in range(draw.randint(0, 50))}
        runs = packing.plan(histogram, capacity)
        rows = []
        for length, n in histogram.items():
            own = sorted(r for r in runs if r[0] == length)
            for (_, rank, first, offset), after in zip(own, [*[r[1] for r in own[1:]], n]):
                rows += [{"sequence_id": first + k, "offset": offset, "length": length} for k in range(after - rank)]
        assert len(rows) == sum(histogram.values())
        check_packing(rows, capacity)


def signs(text):
    """Shingles of five words, each with its occurrence number, by their words."""
    words = [w.strip("*%,!.") for w in (text or "").lower().split()]
    words = [w for w in words if w]
    found, seen = [], Counter()
    for k in range(max(1, len(words) - 4)) if words else ():
        own = tuple(words[k : k + 5])
        found.append((own, seen[own]))
        seen[own] += 1
    return found


def common_in_order(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        before = 0
        for k, y in enumerate(b, 1):
            before, row[k] = row[k], before + 1 if x == y else max(row[k], row[k - 1])
    return row[-1]


def similar(a, b):
    both = common_in_order(a, b) if a and b and 1.8 * len(set(a) & set(b)) >= 0.8 * (len(a) + len(b)) - 1e-9 else 0
    return both and both >= 0.8 * (len(a) + len(b) - both) - 1e-9


def true_pairs(texts):
    found = [signs(t) for t in texts]
    return {(a, b) for a in range(len(texts)) for b in range(a + 1, len(texts)) if similar(found[a], found[b])}


def test_near_dedup_equals_brute_force(spark):
    draw = random.Random(8)
    texts = [None, "", "one two", "One, two!", "***", "%%%", "***"]
    for _ in range(12):
        base = sentence(draw, 150).split()
        for _ in range(draw.randint(1, 9)):
            copy = list(base)
            for _ in range(draw.randint(0, 4)):
                copy[draw.randrange(len(copy))] = "changed" + str(draw.randint(0, 99))
            texts.append(" ".join(copy))
    refrain = "is one he " * 60
    texts += [refrain + sentence(draw, 60) for _ in range(6)] + [texts[9], texts[10].upper()]
    root = list(range(len(texts)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for a, b in sorted(true_pairs(texts) | {(0, 1), (4, 6)}):
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    got = near_dedup.near_classes(frame(spark, texts)).collect()
    assert {r["doc_id"]: r["class_id"] for r in got} == {k: find(k) for k in range(len(texts))}
    sizes = Counter(r["class_id"] for r in got)
    assert all(r["class_size"] == sizes[r["class_id"]] and r["kept"] == (r["doc_id"] == r["class_id"]) for r in got)
    kept = near_dedup.near_dedup(frame(spark, texts))
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(sizes) and kept.columns == frame(spark, texts).columns
    assert near_dedup.near_classes(frame(spark, texts).where("false")).count() == 0
    odd = spark.createDataFrame([(None, "a b c d e f"), (None, "a b c d e f"), (3, "a b c d e f")], "doc_id long, text string")
    assert sorted((str(r["doc_id"]), r["class_id"], r["class_size"], r["kept"]) for r in near_dedup.near_classes(odd).collect()) == [("3", 3, 3, True), ("None", 3, 3, False), ("None", 3, 3, False)]


def test_classes_of_links_in_few_rounds(spark):
    """Classes equal a union-find; edges that are stars already, repeated or not, take no round, and new links none but between classes."""
    from siteshard.llm.common import Scratch

    rng = random.Random(5)
    chain = [(k, k + 1) for k in range(40)]
    stars = [(100 * k, 100 * k + j) for k in range(1, 6) for j in range(1, 9)]
    mixed = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)]
    scratch, made = Scratch(spark), []

    def keep(df):
        made.append(df)
        return scratch.keep(df)

    def table_of(edges):
        return spark.createDataFrame([(min(e), max(e)) for e in edges], "p long, q long")

    def by_hand(edges):
        root = {k: k for e in edges for k in e}
        for _ in root:
            for p, q in edges:
                root[p] = root[q] = min(root[p], root[q])
        return sorted((k, r) for k, r in root.items() if k != r)

    def rows(roots):
        return sorted((r["id"], r["root"]) for r in roots.collect())

    try:
        for edges in (chain, stars, mixed, [(1, 2), (2, 1), (3, 3)], []):
            assert rows(near_dedup.components(table_of(edges) if edges else table_of([(1, 2)]).where("false"), keep)) == by_hand(edges)
        made.clear()
        roots = near_dedup.components(table_of([*stars, *stars]), keep)
        assert rows(roots) == by_hand(stars) and len(made) == 2
        more = [(103, 205), (208, 104), (301, 302), (7, 405), (900, 901)]
        made.clear()
        assert rows(near_dedup.merged(roots, table_of(more), keep)) == by_hand([*stars, *more]) and len(made) == 3
    finally:
        scratch.drop()


def test_near_dedup_of_short_texts(spark):
    """Copies of 6 to 66 words with words added, changed or dropped, and with halves that changed places, are found as brute force finds them."""
    draw = random.Random(31)
    texts = []
    for n in range(6, 67):
        base = sentence(draw, n).split()
        texts += [" ".join(base), " ".join([*base, "added"]), " ".join(base[1:]), " ".join(["changed", *base[1:-1], "last"]), " ".join(base[n // 2 :] + base[: n // 2])]
    texts += ["a very common line of nine words stands here " + sentence(draw, draw.randint(3, 30)) for _ in range(60)]
    got = {r["doc_id"]: r["class_id"] for r in near_dedup.near_classes(frame(spark, texts)).collect()}
    root = list(range(len(texts)))

    def find(k):
        return k if root[k] == k else find(root[k])

    for a, b in sorted(true_pairs(texts)):
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    assert got == {k: find(k) for k in range(len(texts))}


def test_near_links_to_joined_members(spark):
    """Every pair of a bucket counts: texts near one copy only, and not near the source that the copy is joined to."""
    draw = random.Random(21)
    change = lambda words, at: ["new" + str(draw.randint(0, 9999)) if k in at else w for k, w in enumerate(words)]
    source = sentence(draw, 204).split()
    copies = [change(source, {draw.randrange(204)}) for _ in range(150)]
    texts = [" ".join(source)] + [" ".join(c) for c in copies]
    texts += [" ".join(change(c, {20 + draw.randrange(8), 60 + draw.randrange(8), 100 + draw.randrange(8), 140 + draw.randrange(8)})) for c in copies[:40]]
    keys = {}
    rows, found_of = [], []
    for k, t in enumerate(texts):
        found = near_dedup.labelled(near_dedup.shingles(near_dedup.word_hashes(t, keys)))
        found_of.append(found)
        rows.append((k, len(found), [1]))
    reps = spark.createDataFrame(rows, "rep long, n int, keys array<long>")
    from siteshard.llm.common import Scratch

    scratch = Scratch(spark)
    try:
        held = spark.createDataFrame(list(enumerate(texts)), "_id long, text string")
        found = near_dedup.links(scratch.keep(reps), lambda wanted: held.join(wanted, "_id", "left_semi"), scratch.keep)
        root = {r["id"]: r["root"] for r in near_dedup.components(found, scratch.keep).collect()}
    finally:
        scratch.drop()
    for a in range(len(texts)):
        for b in range(a):
            if near_dedup.compared(found_of[a], found_of[b])[0] >= 0.8:
                assert root.get(a, a) == root.get(b, b), (a, b)


@pytest.mark.parametrize("seed", range(4))
def test_near_links_of_graded_texts(spark, seed):
    """One bucket of truncated, extended and edited versions, versions of versions and strangers: classes are those of brute force."""
    draw = random.Random(100 + seed)
    source = sentence(draw, 120).split()
    texts = [source]
    for _ in range(90):
        own = list(draw.choice(texts))
        for _ in range(draw.randint(0, 5)):
            own[draw.randrange(len(own))] = "new" + str(draw.randint(0, 30))
        kind = draw.randint(0, 4)
        own = own[: draw.randint(70, len(own))] if kind == 0 and len(own) > 70 else own + sentence(draw, draw.randint(1, 60)).split() if kind == 1 else sentence(draw, 90).split() if kind == 2 else own
        texts.append(own)
    texts = [" ".join(t) for t in dict.fromkeys(map(tuple, texts))]
    rows = [(k, len(signs(t)), [1]) for k, t in enumerate(texts)]
    from siteshard.llm.common import Scratch

    scratch = Scratch(spark)
    try:
        held = spark.createDataFrame(list(enumerate(texts)), "_id long, text string")
        found = near_dedup.links(scratch.keep(spark.createDataFrame(rows, "rep long, n int, keys array<long>")), lambda wanted: held.join(wanted, "_id", "left_semi"), scratch.keep)
        got = {r["id"]: r["root"] for r in near_dedup.components(found, scratch.keep).collect()}
    finally:
        scratch.drop()
    root = list(range(len(texts)))

    def find(k):
        return k if root[k] == k else find(root[k])

    for a, b in sorted(true_pairs(texts)):
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    assert {k: got.get(k, k) for k in range(len(texts))} == {k: find(k) for k in range(len(texts))}


def test_alignment_decides():
    a = np.arange(100, dtype=np.uint64)
    assert near_dedup.compared(a, a) == (1, 100) and near_dedup.compared(a, a[:70]) == (0, 70) and near_dedup.compared(a, a + np.uint64(1000)) == (0, 0)
    assert near_dedup.compared(a, np.delete(a, [5, 50])) == (0.98, 98)
    assert near_dedup.compared(a, np.concatenate([a[50:], a[:50]])) == (0, 100)  # the same shingles in another order
    draw = random.Random(6)
    for _ in range(300):
        own = draw.sample(range(60), draw.randint(10, 60))
        other = [x if draw.random() > 0.1 else 100 + x for x in own]
        cut, to = draw.randrange(len(other)), draw.randrange(1, 12)
        other = other[:cut] + other[cut + to :] + other[cut : cut + to]
        best = common_in_order(own, other)
        share = best / (len(own) + len(other) - best)
        got, both = near_dedup.compared(np.array(own, np.uint64), np.array(other, np.uint64))
        assert both == len(set(own) & set(other)) and got == pytest.approx(share if share >= 0.8 - 1e-12 else 0)


ODD = [(None, "the first text has no id"), (None, "the second text has none either"), (None, None), (7, "plain words stand here today"), (7, "another text of seven"), (7, "plain words stand here today"), (8, ""), (9, "alone " * 30)]


def odd(spark):
    """Null ids with other texts, an id with two texts, a row that repeats, and columns named like those used inside."""
    return spark.createDataFrame([(i, t, "x", 1.5, "y", 3) for i, t in ODD], "doc_id long, text string, _maybe string, _key0 double, mark string, n int").repartition(3)


def rows_of(df):
    return Counter((r["doc_id"], r["text"]) for r in df.collect())


def test_null_and_repeated_ids(spark):
    """Every filter and every per-row operator goes by the row's own text; nothing unique is lost."""
    docs = odd(spark)
    each = Counter(ODD)
    once = Counter(dict.fromkeys(each, 1))
    assert rows_of(exact_dedup.exact_dedup(docs)) == once - Counter([(None, None)])  # null and empty are equal texts, the larger id stays
    kept = near_dedup.near_dedup(docs)
    assert kept.columns == docs.columns and rows_of(kept) == once - Counter([(None, None)])
    benchmark = spark.createDataFrame([(1, "another text of seven"), (1, "the first text has no id")], "item_id long, text string")
    assert rows_of(decontaminate.decontaminate(docs, benchmark)) == each - Counter([(7, "another text of seven"), (None, "the first text has no id")])
    labels = spark.createDataFrame([(k, 1) for k in (8, 9)], "doc_id long, quality int")
    assert rows_of(quality.good_documents(docs, labels)) == each
    assert quality.classify(docs, labels).count() == len(ODD)
    lines = spark.createDataFrame([(2, "a\nb\nc\nq"), (2, "x\ny\nz\nw"), (1, "a\nb\nc"), (None, "x\ny\nz"), (None, "k\nl\nm")], "doc_id long, text string")
    assert rows_of(line_dedup.dedup_lines(lines)) == Counter([(2, "q"), (2, "w"), (1, "a\nb\nc"), (None, "x\ny\nz"), (None, "k\nl\nm")])
    for got in (token_counts.count_tokens(docs, tokenizer_file("piece_bpe_32k.model")), repeated_bytes.remove_repeated(docs), packing.pack_documents(docs, tokenizer_file("word_bpe_49k.json"))):
        assert Counter(r["doc_id"] for r in got.collect()) == Counter(i for i, _ in ODD)


def test_text_ids_of_conversations(spark):
    rows = [("c-1", 0, "user", "a"), ("c-1", 1, "assistant", "b"), ("none", 0, "user", "z"), (None, 0, "user", "y"), (None, 0, "user", "y")]
    df = spark.createDataFrame([(*r, 1, "w") for r in rows], "conv_id string, turn long, role string, text string, k int, a string")
    got = {r["conv_id"]: (r["n_turns"], r["n_copies"]) for r in collapse_and_render(df).collect()}
    assert got == {"c-1": (2, 1), "none": (1, 1), None: (2, 1)}
    long = spark.createDataFrame([(1, k, "user", "x" * 20) for k in range(5000)] + [(2, k, "user", "x" * 20) for k in range(4999)], "conv_id long, turn long, role string, text string")
    assert [(r["conv_id"], r["n_turns"]) for r in collapse_and_render(long).collect()] == [(1, 5000)]


def test_blocks_of_items(spark, monkeypatch):
    """More items than one pass takes: one row per row all the same, rows that repeat included, and every item is searched for."""
    draw = random.Random(9)
    items = [sentence(draw, 30) for _ in range(9)]
    texts = [sentence(draw, 40) + " " + i + " " + sentence(draw, 40) for i in items] + [sentence(draw, 50)]
    ids = [None if k % 4 == 0 else k for k in range(10)]
    docs = spark.createDataFrame([*zip(ids, texts), (1, texts[1]), (None, texts[0])], "doc_id long, text string")
    benchmark = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    got = []
    for size in (2_000, 4):
        monkeypatch.setattr(decontaminate, "BLOCK", size)
        got.append(sorted((str(r["doc_id"]), r["item_id"] if r["contaminated"] else None, r["contaminated"]) for r in decontaminate.contaminated(docs, benchmark).collect()))
    assert got[0] == got[1] and len(got[0]) == 12 and sum(g[2] for g in got[0]) == 11


def test_scores_equal_the_formula(spark):
    """Each score against the softmax over the average of the bucket vectors, computed without the memory of words."""
    draw = random.Random(5)
    texts = [sentence(draw, draw.randint(1, 80)) for _ in range(40)] + ["again again again", "", "ünï çödé " * 9]
    labels = [int(draw.random() < 0.5) for _ in texts]
    model = quality.train(texts, labels)
    got = {r["doc_id"]: r["score"] for r in quality.score(frame(spark, [*texts, None]).select("doc_id", "text"), model).collect()}
    for k, text in enumerate([*texts, None]):
        words = (text or "").split()
        of = [quality.ALWAYS] + [b for w in words for b in quality.buckets(w)] + [quality.AGAIN for a, b in zip(words, words[1:]) if a == b]
        assert got[k] == pytest.approx(1 / (1 + np.exp(-np.mean([model.weight[b] for b in of]))))


def test_buckets_of_many_words(monkeypatch):
    draw = random.Random(17)
    words = ["a", "banana", "ananananana", "日本語", "😀" * 6, "x\ud800y", "z" * 3_000] + ["".join(draw.choice("abcéß語😀<>") for _ in range(draw.randint(1, 12))) for _ in range(400)]
    for size in (1, 50, 200_000):
        monkeypatch.setattr(quality, "HASHED_AT_ONCE", size)
        place, bucket = quality.many_buckets(words)
        assert all(sorted(bucket[place == k].tolist()) == sorted(quality.buckets(w)) for k, w in enumerate(words))
    at, share = next(quality.bags(["banana banana x"]))
    of = Counter([quality.ALWAYS, quality.AGAIN, *quality.buckets("banana") * 2, *quality.buckets("x")])
    assert at.tolist() == sorted(of) and share.tolist() == pytest.approx([of[b] / of.total() for b in sorted(of)])


def test_every_labelled_row_is_learned_from(spark):
    """A word that stands only in the labelled rows after the 4,000 of smallest hash is learned."""
    ids = [k for k in range(5_800) if zlib.crc32(str(k).encode()) % 5]
    order = [r["id"] for r in spark.createDataFrame([(k,) for k in ids], "id long").orderBy(F.xxhash64("id")).collect()]
    late, draw = set(order[4_000:]), random.Random(18)
    rows = [(k, ("mark " if k in late else "") + " ".join(draw.choices(WORDS, k=6)), int(k in late or draw.random() < 0.5)) for k in ids]
    assert len(late) > 500
    docs = spark.createDataFrame(rows, "doc_id long, text string, quality int")
    model = quality.fit(docs, docs.select("doc_id", "quality"))
    with_mark, without_mark = quality.scores(["mark " + " ".join(WORDS[:6]), " ".join(WORDS[:6])], model, {})
    assert with_mark > without_mark + 0.1


def test_model_is_the_mean_of_its_members(spark, monkeypatch):
    draw = random.Random(19)
    rows = [(k, " ".join(draw.choices(WORDS, k=12)), draw.randint(0, 1)) for k in range(200)] + [(3, "an id that repeats", 1), (None, "no id", 1), (7, None, 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, quality int")
    labels = docs.where("text is not null").groupBy("doc_id").agg(F.first("quality").alias("quality"))
    monkeypatch.setattr(quality, "MEMBER", 30)
    got = quality.fit(docs.select("doc_id", "text"), labels).weight
    marked = docs.select("doc_id", "text").join(labels, "doc_id").where(~quality.held_out())
    members = -(-marked.count() // 30)
    where = F.pmod(F.xxhash64(F.lit("member"), "doc_id", "text"), F.lit(members)).alias("m")
    kept = marked.where("text is not null").select(where, "text", "quality", F.xxhash64("doc_id").alias("o"), "doc_id").orderBy("m", "o", "doc_id", "quality", "text").collect()
    parts = [[r for r in kept if r["m"] == m] for m in range(members)]
    total = sum(quality._descend(list(quality.bags([r["text"] for r in p])), [r["quality"] for r in p]) * len(p) for p in parts if p)
    assert members == 6 and np.allclose(got, total / len(kept), atol=1e-9)


def test_texts_are_shuffled_once_for_their_members(spark):
    import pyarrow as pa

    rows = [(k, " ".join([str(k)] + WORDS[k % 30 : k % 30 + 9])) for k in [*range(300), 5, 6, 6]] + [(6, "other words"), (7, None), (None, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    marked = spark.createDataFrame([(k, k % 2) for k in range(0, 200)] + [(6, 1), (6, 0), (900, 1)], "_id long, _label int")
    for most in ("-1", "10m"):  # without and with a broadcast
        before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", most)
        try:
            dealt = quality._dealt(docs, marked, 7)
            plan = dealt._jdf.queryExecution().executedPlan().toString()
            got = dealt.select(F.spark_partition_id().alias("part"), "*").collect()
        finally:
            spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
        assert plan.count("REPARTITION_BY_NUM") == 1 and "Exchange hashpartitioning(_member" in plan
        assert len({(r["part"], r["_member"]) for r in got}) == len({r["_member"] for r in got}) == 7
        assert sum(r["text"] is not None for r in got) >= 203  # each text that may have a label, once
        batches = [pa.RecordBatch.from_pylist([{k: r[k] for k in ("_member", "doc_id", "_label", "text")} for r in got[at : at + 50]], pa.schema([("_member", pa.int64()), ("doc_id", pa.int64()), ("_label", pa.int32()), ("text", pa.string())])) for at in range(0, len(got), 50)]
        pairs = Counter((r["_label"], r["text"]) for b in quality._met(iter(batches)) for r in b.to_pylist())
        labels = [tuple(r) for r in marked.collect()]
        assert pairs == Counter((label, text) for k, text in rows for i, label in labels if k == i and text is not None)


def test_members_that_take_much_memory_are_several(monkeypatch):
    import pyarrow as pa

    draw = random.Random(20)
    texts = [" ".join(draw.choices(WORDS, k=20)) for _ in range(60)]
    batches = [pa.RecordBatch.from_pydict({"_member": [k // 40 for k in range(at, at + 20)], "_label": [k % 2 for k in range(20)], "text": texts[at : at + 20]}) for at in (0, 20, 40)]
    for most, pieces in ((1 << 30, 2), (20_000, 3)):
        monkeypatch.setattr(quality, "MEMBER_BYTES", most)
        got = [r for b in quality._members(iter(batches)) for r in b.to_pylist()]
        assert sum(r["n"] for r in got) == 60 and sum(r["n"] for r in got if r["_member"] == 0) == 40 and len(got) >= pieces
        assert len({(r["_member"], r["piece"]) for r in got}) == len(got)


def test_tree_verdicts(spark):
    """Verdicts and scores of URLs that no rule fits against a walk through the trees in Python."""
    draw = random.Random(14)
    urls = [f"https://site{draw.randint(0, 30)}.{draw.choice(['com', 'net', 'org', 'io', 'dev'])}/{draw.choice(['en', 'de', 'es', 'fr'])}/{draw.randint(0, 99)}{'?a=1&b=2' * draw.randint(0, 2)}" for _ in range(600)] + [None, "odd", "://", "ftp://x"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    host, path = url_filter.parts(F.col("url"))
    split = pages.withColumn("host", host).withColumn("path", path)
    rule, verdict = url_filter.matched(F.col("host"), F.col("path"), url_filter.RULES)
    ruled = split.withColumn("rule", rule).withColumn("label", verdict)
    model = url_filter.fit(ruled)
    columns = url_filter.lexical(F.col("url"), F.col("host"), F.col("path"))
    facts = {r["page_id"]: r for r in ruled.select("page_id", "label", url_filter.suffix(F.col("host")).alias("suffix"), *[c.alias(k) for k, c in columns.items()]).collect()}
    got = {r["page_id"]: r for r in url_filter.judge(pages).collect()}
    assert model.trees and len(got) == len(urls)
    for k, row in facts.items():
        x = [*[row[c] for c in columns], model.suffix_rate.get(row["suffix"], model.prior)]
        total = model.base
        for node in model.trees:
            while not isinstance(node, float):
                node = node[2] if x[node[0]] <= node[1] else node[3]
            total += node
        score = 1 / (1 + np.exp(-total))
        assert got[k]["score"] == pytest.approx(score, abs=1e-8) and got[k]["verdict"] == (row["label"] or ("block" if score > 0.5 else "allow"))
    n = sum(ord(c) > 0 for c in urls[0])
    counts = Counter(urls[0])
    assert facts[0]["length"] == n and facts[0]["digit_ratio"] == pytest.approx(sum(c.isdigit() for c in urls[0]) / n) and facts[0]["entropy"] == pytest.approx(-sum(v / n * np.log2(v / n) for v in counts.values()), abs=1e-8)


def test_batch_settings_come_back(spark):
    before = {k: spark.conf.get(k) for k in ("spark.sql.execution.arrow.maxRecordsPerBatch", "spark.sql.execution.arrow.maxBytesPerBatch")}
    with small_batches(spark):
        assert spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == "1000"
    assert before == {k: spark.conf.get(k) for k in before}


def test_decontamination(spark):
    draw = random.Random(3)
    items = [sentence(draw, draw.randint(20, 60)) + ". " + sentence(draw, 8) + "." for _ in range(30)]
    words_of = [i.split() for i in items]
    clean = [sentence(draw, draw.choice([5, 100, 600])) for _ in range(80)]
    texts = list(clean)
    leaked = {}
    for k in range(30):
        leaked[len(texts)] = k
        texts.append(sentence(draw, 80) + " " + items[k].upper() + " " + sentence(draw, 80))
        leaked[len(texts)] = k
        changed = [w if draw.random() > 0.12 else "other" for w in words_of[k]]
        texts.append(sentence(draw, 50) + " " + " ".join(changed) + " " + sentence(draw, 50))
    texts += [None, ""]
    benchmark = spark.createDataFrame([*enumerate(items), (99, None), (98, "..."), (None, "x")], "item_id long, text string")
    got = {r["doc_id"]: r for r in decontaminate.contaminated(frame(spark, texts), benchmark).collect()}
    assert len(got) == len(texts)
    found = [k for k in leaked if got[k]["contaminated"] and got[k]["item_id"] == leaked[k]]
    assert len(found) >= 0.95 * len(leaked) and not any(got[k]["contaminated"] for k in range(len(texts)) if k not in leaked)
    none = benchmark.where("false")
    assert not any(r["contaminated"] for r in decontaminate.contaminated(frame(spark, texts), none).collect())
    kept = decontaminate.decontaminate(frame(spark, texts), benchmark)
    assert kept.count() == sum(not r["contaminated"] for r in got.values()) and kept.columns == frame(spark, texts).columns
    assert decontaminate.contaminated(frame(spark, texts).where("false"), benchmark).count() == 0


def test_cosine_search_recall(spark):
    """Of the passages most like an item by exact TF-IDF the reduced space keeps 0.9 or more as candidates."""
    spark_docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet("/root/testdata/sf0.01/benchmark.parquet").collect()]
    hit = total = 0
    got = {r["doc_id"]: r for r in decontaminate.search(spark_docs, decontaminate.build(spark_docs, items)).collect()}
    plain = [" " + " ".join(decontaminate.words(t)) + " " for _, t in items]
    for r in spark_docs.collect():
        text = " " + " ".join(decontaminate.words(r["text"])) + " "
        if any(p in text for p in plain):
            total += 1
            hit += got[r["doc_id"]]["contaminated"]
    assert total > 10 and hit >= 0.9 * total


def test_long_items_are_found(spark):
    """Items of 75 to 300 words, whole or with a third of the words changed, are found in longer documents."""
    draw = random.Random(11)
    items = [sentence(draw, n) + ". " + sentence(draw, 8) + "." for n in (75, 100, 150, 200, 300) for _ in range(4)]
    texts, wanted = [], []
    for k, item in enumerate(items):
        own = item.split()
        third = [w if draw.random() > 0.33 or n >= len(own) - 8 else "other" for n, w in enumerate(own)]
        for part in (own, third):
            texts.append(" ".join([sentence(draw, draw.randint(50, 150)), *part, sentence(draw, draw.randint(50, 150))]))
            wanted.append(k)
    clean = [sentence(draw, 300) for _ in range(40)]
    benchmark = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    got = {r["doc_id"]: r for r in decontaminate.contaminated(frame(spark, texts + clean), benchmark).collect()}
    missed = [k for k, item in enumerate(wanted) if not got[k]["contaminated"] or got[k]["item_id"] != item]
    assert not missed and not any(got[k]["contaminated"] for k in range(len(texts), len(got)))


def altered_passages(spark):
    """Recall of candidates() against exact TF-IDF cosine, all words counted, at every word offset: (pairs of text and item found, pairs)."""
    draw = random.Random(12)
    items = [sentence(draw, n) for n in (15, 25, 40, 60, 100, 200) for _ in range(40)]
    texts = []
    for k, item in enumerate(items):
        own = [w if draw.random() < (1, 0.8, 0.6, 0.5)[k % 4] else draw.choice(WORDS) + str(draw.randint(0, 60)) for w in item.split()]
        texts.append(" ".join([sentence(draw, draw.randint(20, 90)), *own, sentence(draw, draw.randint(20, 90))]))
    index = decontaminate.build(frame(spark, texts), list(enumerate(items)))
    tokens, own = [decontaminate.words(t) for t in texts], [decontaminate.words(t) for t in items]
    vocabulary = {w: k for k, w in enumerate(sorted({w for t in tokens + own for w in t}))}
    seen = Counter(w for t in tokens for w in set(t))
    weight = np.array([max(np.log((1 + len(texts)) / (1 + seen[w])), 0.05) for w in vocabulary])

    def units(rows):
        out = np.zeros((len(rows), len(vocabulary)))
        for k, row in enumerate(rows):
            np.add.at(out[k], [vocabulary[w] for w in row], 1)
        out *= weight
        return out / np.linalg.norm(out, axis=1, keepdims=True)

    parts = [(k, p) for k, w in enumerate(own) for p in decontaminate._parts(w)]
    targets, owner = units([p for _, p in parts]), np.array([k for k, _ in parts])
    true = set()
    for d, t in enumerate(tokens):
        cosine = units([t[k : k + decontaminate.PASSAGE] for k in range(max(1, len(t) - decontaminate.PASSAGE + 1))]) @ targets.T
        true |= {(d, int(k)) for k in owner[cosine.max(0) >= decontaminate.COSINE]}
    found = {(d, int(k)) for d, _, ks, _ in decontaminate.candidates([decontaminate._look_up(t, index.vocabulary) for t in texts], index) for k in ks}
    return len(true & found), len(true)


def test_candidate_recall_on_altered_passages(spark):
    hit, total = altered_passages(spark)
    print(f"candidate recall {hit} of {total}")
    assert total > 150 and hit >= 0.9 * total


def test_candidate_recall_of_a_fit_on_few_documents(spark, monkeypatch):
    """As above where the fit reads 40 of the 240 documents: every document is counted and searched all the same."""
    monkeypatch.setattr(decontaminate, "SAMPLE", 40)
    hit, total = altered_passages(spark)
    print(f"candidate recall {hit} of {total}, fitted on 40 documents")
    assert total > 150 and hit >= 0.9 * total


def test_space_is_fitted_on_every_document(spark, monkeypatch):
    """The reduced space is that of the same randomised SVD over the dense matrix of all 900 documents and the items, also in many small blocks."""
    monkeypatch.setattr(decontaminate, "RANK", 3)
    monkeypatch.setattr(decontaminate, "CELLS", 500)
    draw = random.Random(8)
    topics = [[w + str(k) for w in WORDS[:12]] for k in range(6)]
    texts = [" ".join(draw.choices(draw.choices(topics, (32, 16, 8, 4, 2, 1))[0], k=draw.randint(1, 60)) + ["elsewhere"]) for _ in range(898)] + [None, ""]
    items = [" ".join(t) for t in topics]
    index = decontaminate.build(frame(spark, texts), list(enumerate(items)))

    def counts(rows):
        out = np.zeros((len(rows), len(index.vocabulary)))
        for k, row in enumerate(rows):
            for w in decontaminate.words(row or ""):
                if w in index.vocabulary:
                    out[k, index.vocabulary[w]] += 1
        return out

    own = counts(texts)
    weight = np.maximum(np.log((1 + len(texts)) / (1 + (own > 0).sum(0))), 0.05)
    docs, wanted = (x * weight / np.maximum(np.linalg.norm(x * weight, axis=1, keepdims=True), 1e-12) for x in (own, counts(items)))
    both = docs.T @ docs / len(texts) + decontaminate.ITEM_SHARE * wanted.T @ wanted / len(items)
    width = decontaminate.RANK + decontaminate.OVERSAMPLE
    basis, _ = np.linalg.qr(both @ np.random.default_rng(decontaminate.SEED).standard_normal((len(weight), width)))
    right = basis @ np.linalg.eigh(basis.T @ both @ basis)[1][:, ::-1][:, : decontaminate.RANK]
    got = index.vectors[:-1] / weight[:, None]
    assert np.abs(got @ got.T - right @ right.T).max() < 1e-3


def test_words_are_those_of_the_pattern():
    draw = random.Random(16)
    letters = [chr(c) for c in [*range(0x2100), *range(0x4E00, 0x4E80), *range(0x1F600, 0x1F640)]] + [" "] * 900 + ["a", "Z", "_", "é", "ß", "İ"] * 100
    for size in (0, 1, 5, 40, 2_000):
        for _ in range(200):
            text = "".join(draw.choice(letters) for _ in range(size))
            assert decontaminate.words(text) == re.findall(r"\w+", text.lower())
    odd = "one\u00a0two\u2014three\x1cfour\ud800five _six_ \u0130x"
    assert decontaminate.words(odd) == re.findall(r"\w+", odd.lower())


def test_common_subsequence():
    draw = random.Random(5)
    for _ in range(200):
        a, b = ([draw.randint(0, 5) for _ in range(draw.randint(1, 30))] for _ in range(2))
        table = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                table[i + 1][j + 1] = table[i][j] + 1 if x == y else max(table[i][j + 1], table[i + 1][j])
        assert decontaminate.common_subsequence(a, b) == table[-1][-1]


def judged_one_by_one(texts, index):
    """The verdicts by their definition: every stretch of every candidate pair is read, none is left out."""
    d, out = decontaminate, [(None, 0.0, 0.0, False)] * len(texts)
    for k, starts, items, cosine in d.candidates(texts, index):
        found = []
        for i in sorted(set(items.tolist())):
            item_id, own, answer = index.items[i]
            margin, ratio, right = 3 * max(d.PASSAGE, len(own)) // 2, 0.0, False
            for first, last in d._joined(np.unique(starts[items == i]), len(own)):
                for low in range(first - margin, max(first - margin, last - 2 * margin) + margin, margin):
                    region = texts[k][max(0, low) : low + d.PASSAGE + 2 * margin].tolist()
                    part = d.common_subsequence(own, region) / len(own)
                    near = part >= d.WITH_ANSWER and d.common_subsequence(answer, region) >= d.ANSWER * len(answer) and d._dense(own, region)
                    ratio, right = max(ratio, part), right or part >= d.SUBSEQUENCE or near
            found.append((right, ratio, float(cosine[items == i].max()), -item_id))
        right, ratio, nearest, item_id = max(found)
        out[k] = (-item_id, nearest, ratio, right)
    return out


@pytest.mark.parametrize("bits", [64, 24])
def test_verdicts_are_those_of_every_stretch(bits, monkeypatch):
    """Also for an item with most of its words in one stretch and the answer in another, beside one that is found, and with tables of few items."""
    monkeypatch.setattr(decontaminate, "BITS", bits)
    monkeypatch.setattr(decontaminate, "CELLS", 500)
    draw = random.Random(29)
    many = 120
    owns = [[draw.randrange(many) for _ in range(draw.choice((6, 20, 24, 25, 40, 64, 64, 70, 130)))] for _ in range(14)]
    items = [(5 * k, own, own[-5:]) for k, own in enumerate(owns)]
    parts = [(k, np.bincount(p, minlength=many)) for k, own in enumerate(owns) for p in decontaminate._parts(own)]
    targets = np.array([p / np.linalg.norm(p) for _, p in parts], np.float32)
    index = decontaminate.Index({str(w): w for w in range(many)}, np.eye(many + 1, many, dtype=np.float32), items, targets, np.array([k for k, _ in parts]))

    def some(own):
        a, share = draw.randrange(len(own)), draw.choice((0.5, 0.6, 0.9, 1))
        return [w for w in draw.choice((own, own[a:], own[: a + 1])) if draw.random() < share]

    texts = [np.zeros(0, np.int64), np.full(300, many)]
    for _ in range(400):
        own = [x for _ in range(draw.randint(1, 6)) for x in some(draw.choice(owns[:14])) + [draw.choice((many, draw.randrange(many))) for _ in range(draw.choice((0, 5, 150)))]]
        texts.append(np.array(own or [many], np.int64))
    got, wanted = decontaminate._judged(texts, index), judged_one_by_one(texts, index)
    assert sum(w[3] for w in wanted) > 100 and sum(w[0] is not None and not w[3] for w in wanted) > 20
    assert [g[:1] + g[2:] for g in got] == [w[:1] + w[2:] for w in wanted]
    assert np.abs(np.array([g[1] - w[1] for g, w in zip(got, wanted)])).max() < 1e-6


def test_item_found_in_one_stretch_with_more_words_in_another():
    """Beside another item that is found already: of two that are found, that with more words is named."""
    a, b, gap = list(range(40)), list(range(40, 80)), [80] * 300
    text = np.array(a[16:] + gap + a[15::-1] + gap + b[:28] + gap + b[18:])
    index = decontaminate.Index({str(w): w for w in range(80)}, np.eye(81, 80, dtype=np.float32), [(0, a, a[-5:]), (5, b, b[-5:])], np.eye(2, dtype=np.float32).repeat(40, 1) / np.float32(40**0.5), np.array([0, 1]))
    assert decontaminate._judged([text], index)[0][0::2] == (5, 0.7) and decontaminate._judged([text], index)[0][3]


@pytest.mark.parametrize("ranked, hashed", [(30, 100_000), (11, 1_000), (1, 100_000)])
def test_sketches_are_of_the_smallest_hashes(ranked, hashed, monkeypatch):
    """Also where the bound leaves too few shingles of a sketch, in steps of few sketches, and with equal shingles."""
    monkeypatch.setattr(near_dedup, "RANKED", ranked)
    monkeypatch.setattr(near_dedup, "HASHED", hashed)
    draw, low = random.Random(7), (1 << 64) - 1

    def mix(x):
        x ^= x >> 32
        x = x * 0xD6E8FEB86659FD93 & low
        return x ^ x >> 29

    texts = [[draw.getrandbits(64) for _ in range(n)] for n in (51, 60, 200, 1_500)] + [[5] * 30 + [9] * 30]
    got = near_dedup.sketches([near_dedup.chosen(np.array(t, np.uint64)) for t in texts])
    for text, row in zip(texts[:4], got.tolist()):
        for k in range(0, near_dedup.SKETCHES, 9):
            seed = (k + 1) * 0xE7037ED1A0B428DB & low
            wanted = seed
            for at in sorted(sorted(range(len(text)), key=lambda at: mix(text[at] * 0x9E3779B97F4A7C15 & low ^ seed))[: near_dedup.TAKEN]):
                wanted = mix((wanted * 0xC2B2AE3D27D4EB4F + text[at]) & low)
            assert row[k] == wanted


def expected_url(url):
    host, path = "", ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        cut = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
        host, path = "".join(c.lower() if c.isascii() else c for c in rest[:cut]), rest[cut:]
        path = path[: min([path.find(c) for c in "?#" if c in path], default=len(path))]
    rule = None
    for r in sorted(url_filter.RULES, key=lambda r: len(r.text)):
        if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path):
            rule = r
    return host, path, rule


def test_url_filter(spark):
    urls = [None, "", "no scheme", "http://a.COM/en/x", "https://example.com/en/77?q=1", "http://notexample.com/en/7", "http://x.net/de/1#f", "http://example.net/de/8", "http://m.example.net/de/88/", "http://org/es/", "ftp://ÄB.org/es/?a://b", "x://?/en/", "http://com?/en/", "://com/en/", "http://com/EN/"]
    urls += [f"http://h{k % 7}.{d}.{s}/{p}/{k}" for k in range(60) for d, s, p in (("a", "com", "en"), ("b", "net", "de"), ("c", "org", "fr"))]
    df = spark.createDataFrame([(k, u, "y") for k, u in enumerate(urls)], "page_id long, url string, host string")
    got = {r["page_id"]: r for r in url_filter.judge(df).collect()}
    for k, url in enumerate(urls):
        host, path, rule = expected_url(url)
        assert (got[k]["host"], got[k]["path"], got[k]["rule"]) == (host, path, rule.text if rule else None), url
        assert got[k]["verdict"] in ("allow", "block") and (rule is None or got[k]["verdict"] == rule.verdict)
    assert url_filter.judge(df.where("false")).count() == 0
    assert {r["verdict"] for r in url_filter.judge(df.where("url is null")).collect()} == {"allow"}


def test_boosting_learns():
    draw = np.random.default_rng(0)
    x = draw.normal(size=(2000, 4))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0.5)).astype(float)
    base, trees = url_filter.boost(x[:1500], y[:1500])

    def walk(node, row):
        return node if isinstance(node, float) else walk(node[2] if row[node[0]] <= node[1] else node[3], row)

    right = [(base + sum(walk(t, r) for t in trees) > 0) == bool(label) for r, label in zip(x[1500:], y[1500:])]
    assert np.mean(right) > 0.9


def brute_repeated(texts):
    counts, bodies = Counter(), [(t or "").encode() for t in texts]
    for b in bodies:
        counts.update(b[i : i + 200] for i in range(len(b) - 199))
    for b in bodies:
        gone = bytearray(len(b))
        for i in range(len(b) - 199):
            if counts[b[i : i + 200]] > 1:
                gone[i : i + 200] = b"\1" * 200
        spans = sum(1 for i in range(len(gone)) if gone[i] and (i == 0 or not gone[i - 1]))
        yield len(b), sum(gone), spans, hashlib.sha256(bytes(x for x, g in zip(b, gone) if not g)).hexdigest()


@pytest.mark.parametrize("together", [2048, 3])
def test_repeated_bytes_equal_brute_force(spark, together, monkeypatch):
    monkeypatch.setattr(repeated_bytes, "TOGETHER", together)
    draw = random.Random(5)
    noise = lambda n: "".join(draw.choice("abcdefg hé") for _ in range(n))
    parts = [noise(n) for n in (150, 199, 200, 201, 260, 400)]
    texts = [None, "", noise(50), "a" * 1000, "b" * 250, "ab" * 300]
    for _ in range(80):
        texts.append("".join(noise(draw.choice([0, 3, 50, 300])) + draw.choice(parts)[draw.choice([0, 0, 0, 5, 60]) :] for _ in range(draw.randint(1, 4))))
    base = noise(2000)
    for _ in range(20):
        copy = list(base)
        for _ in range(draw.randint(0, 10)):
            copy[draw.randrange(len(copy))] = "Z"
        texts.append("".join(copy))
    texts += [texts[40], texts[41]]
    got = {r["doc_id"]: tuple(r)[1:5] for r in repeated_bytes.remove_repeated(frame(spark, texts)).collect()}
    assert got == dict(enumerate(brute_repeated(texts)))


def test_repeated_bytes_edges(spark):
    empty = frame(spark, ["x"]).where("false")
    assert repeated_bytes.remove_repeated(empty).count() == 0
    text = "".join(random.Random(1).choice("abcdef") for _ in range(300))
    twice = spark.createDataFrame([(None, text), (None, text), (7, text[:100])], "doc_id long, text string")
    assert sorted((r["n_bytes"], r["n_removed"]) for r in repeated_bytes.remove_repeated(twice).collect()) == [(100, 0), (300, 300), (300, 300)]


def test_contexts_cover_every_string_once():
    draw = np.random.default_rng(3)
    for n in (200, 201, 500, 5000):
        first, last, place, _ = repeated_bytes.contexts(draw.integers(97, 105, n, dtype=np.uint8))
        assert first[0] == 0 and last[-1] == n - 200 and (first[1:] == last[:-1] + 1).all() and (place >= last).all() and (place <= first + 136).all()
