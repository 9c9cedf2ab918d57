"""Every operator on hard rows, and against brute force, round trips or held-out accuracy."""

import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from blockgraph.llm import chat, decontaminate, fingerprint, neardup, packing, quality, sentences, toxicity, training_order, warc
from blockgraph.llm import text as T
from blockgraph.llm.bpe import Encoder
from blockgraph.llm.queries import vocabulary

DOCS = "doc_id long, text string, lang string, source string, n_chars long, cluster string, _lost long, key int"
WORDS = [a + b for a in ("ba", "co", "du", "fe", "gi", "ho", "ju", "ka") for b in ("lo", "mi", "nu", "pa", "re", "si", "ta", "vu")]


def prose(rng, n):
    out = []
    for i in range(n):
        w = rng.choice(WORDS)
        out.append(w.capitalize() if i % 9 == 0 else w)
        if i % 9 == 8:
            out[-1] += "."
    return " ".join(out)


def corpus():
    rng = random.Random(5)
    base = [prose(rng, rng.randrange(20, 200)) for _ in range(30)]
    rows = [(i, t) for i, t in enumerate(base)]
    rows += [(100, base[0]), (101, base[0].replace(base[0].split()[30 % len(base[0].split())], "zzz", 1) if len(base[0].split()) > 30 else base[0]), (102, ""), (103, None), (None, base[1]), (None, None), (104, "  \n\t "), (105, "one"), (106, "one two"), (107, "né " * 40)]
    rows += [(3, base[3]), (3, base[3])]
    rows += [(108, prose(rng, 30_000))]
    return [(i, t, "en", None, None if t is None else len(t), "x", 1, 2) for i, t in rows]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), DOCS)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


def shingle_set(t, k):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


def test_words_in_slices_equal_words_at_once(monkeypatch):
    t = prose(random.Random(1), 500) + "éè x"
    data, off = T.utf8(pa.array([t, None, "", "a b"]))
    whole, rows, starts, ends = T.words(data, off)
    assert [data[s:e].tobytes().decode() for s, e in zip(starts, ends)][: 3] == t.split()[:3]
    monkeypatch.setattr(T, "SLICE", 64)
    cut, rows2, _, _ = T.words(data, off)
    assert (whole == cut).all() and (rows == rows2).all() and rows.tolist()[1:4] == [len(t.split())] * 3


def test_encoder_equals_library():
    from tokenizers import Tokenizer

    lib, enc = Tokenizer.from_file(vocabulary()), Encoder(vocabulary())
    rng = random.Random(3)
    cases = ["don't 'tis I'd've we're", "  a\n\n b\t", "", "<|endoftext|>", "日本語 text", "éè 12ab"] + ["".join(rng.choice("ab's tlrevd\n1.,é ") for _ in range(rng.randrange(30))) for _ in range(400)]
    for c, got in zip(cases, enc.encode(cases)):
        assert got.tolist() == lib.encode(c, add_special_tokens=False).ids, c


def test_near_duplicates_against_brute_force(spark, docs, none):
    rows = docs.select("doc_id", "text").collect()
    sets = {r[0]: shingle_set(r[1], 4) for r in rows if r[0] is not None}
    ids = sorted(sets)
    label = {i: i for i in ids}
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                lo, hi = sorted((label[a], label[b]))
                label = {k: lo if v == hi else v for k, v in label.items()}
    out = neardup.near_duplicates(docs, neardup.NearDupParams(shingle=4, tile=3)).collect()
    assert len(out) == len(rows)
    for r in out:
        if r["doc_id"] is None:
            assert r["component_id"] is None
        else:
            assert r["component_id"] == label[r["doc_id"]] and r["n_shingles"] == len(sets[r["doc_id"]]) and r["kept"] == (label[r["doc_id"]] == r["doc_id"])
    kept = neardup.drop_near_duplicates(docs, neardup.NearDupParams(shingle=4))
    left = [r["doc_id"] for r in kept.collect()]
    assert kept.columns == docs.columns and left.count(3) == 1 and 100 not in left and left.count(None) == 2 and {102, 103, 104} <= set(left)
    assert neardup.near_duplicates(none).count() == 0


def test_odd_sketch_estimates_high_similarity():
    h = neardup.Hasher(p := neardup.NearDupParams())
    every = T.mix(T.stream(1, 1100))
    other = np.sort(np.concatenate([every[:900], every[1000:]]))
    a, b = h.odd_sketch(h.samples(np.sort(every[:1000]))), h.odd_sketch(h.samples(other))
    bits = int(np.bitwise_count(a ^ b).sum())
    est = neardup.similarity_from_odd_sketches(np.array([bits]), p.sketch_bits, p.samples)[0]
    assert abs(est - 900 / 1100) < 0.1


def spans_by_hand(rows, k, least):
    """Sentences by a scan, spans by nested loops: (text, sentences, removed) of every row."""
    cut = {}
    for d, t in rows:
        parts = re.findall(r"[^ \t\n\v\f\r]+[ \t\n\v\f\r]*", t)
        sentences = []
        fresh = True
        for w in parts:
            body = w.rstrip(" \t\n\v\f\r")
            sentences.append([]) if fresh else None
            sentences[-1].append(w)
            fresh = body[-1] in ".!?" or "\n" in w[len(body) :]
        cut[d] = sentences
    where = {}
    for d in sorted(cut):
        n = [len(s) for s in cut[d]]
        spans = set()
        for i in range(len(n)):
            ends = [j for j in range(i + k, len(n) + 1) if sum(n[i:j]) >= least]
            begins = [j for j in range(0, i + 2 - k) if sum(n[j : i + 1]) >= least]
            spans |= {(i, min(ends))} if ends else set()
            spans |= {(max(begins), i + 1)} if begins else set()
        for i, j in sorted(spans):
            key = tuple(re.sub("[A-Z]", lambda m: m[0].lower(), w.strip()) for s in cut[d][i:j] for w in s)
            where.setdefault(key, []).append((d, i, j))
    gone = {(d, x) for v in where.values() for d, i, j in sorted(v)[1:] for x in range(i, j)}
    return {d: ("".join(w for x, s in enumerate(cut[d]) if (d, x) not in gone for w in s), len(cut[d]), sum((d, x) in gone for x in range(len(cut[d])))) for d in cut}


def test_spans_against_brute_force(spark):
    rng = random.Random(12)
    pool = [" ".join(rng.choice(WORDS) for _ in range(rng.randrange(1, 9))) + rng.choice([". ", "! ", "\n", ".\n\n", "? "]) for _ in range(40)]
    rows = [(i, "".join(rng.choice(pool) for _ in range(rng.randrange(1, 25)))) for i in range(60)]
    for p in (sentences.SpanParams(2, 1), sentences.SpanParams(3, 1), sentences.SpanParams(2, 14), sentences.SpanParams(1, 10)):
        got = {r["doc_id"]: (r["text"], r["_sentences"], r["_removed"]) for r in sentences.remove_repeated_spans(spark.createDataFrame(rows, "doc_id long, text string"), p).collect()}
        assert got == spans_by_hand(rows, p.sentences, p.min_words), p


def test_spans_keep_the_first_passage(spark, docs, none):
    rng = random.Random(8)
    passage = prose(rng, 63) + "\n"
    rows = [(i, prose(rng, 45) + "\n" + (passage if i in (2, 5, 7) else "") + prose(rng, 45), "x") for i in range(9)]
    d = spark.createDataFrame(rows, "doc_id long, text string, rest string")
    out = {r["doc_id"]: r for r in sentences.remove_repeated_spans(d).collect()}
    for i, t, rest in rows:
        assert out[i]["rest"] == rest
        assert out[i]["text"] == (t if i not in (5, 7) else t.replace(passage, "")), i
    hard = sentences.remove_repeated_spans(docs)
    assert hard.count() == docs.count() and hard.where("text is null").count() == 2
    assert hard.where("doc_id = 100 and _removed = _sentences").count() == 1
    assert sentences.remove_repeated_spans(none).count() == 0


def test_spans_of_a_script_without_blanks(spark):
    rng = random.Random(5)
    line = lambda: "".join(chr(0x4E00 + rng.randrange(900)) for _ in range(60)) + rng.choice("。！？")
    passage = "".join(line() for _ in range(6))
    rows = [(i, "".join(line() for _ in range(4)) + (passage if i in (1, 3) else "") + line()) for i in range(5)]
    out = {r["doc_id"]: r["text"] for r in sentences.remove_repeated_spans(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert out == {i: t.replace(passage, "") if i == 3 else t for i, t in rows}


def test_decontamination_finds_verbatim_and_edited_items(spark, docs, none):
    rng = random.Random(11)
    fresh = lambda n: " ".join("".join(rng.choice("bcdfglmnprst") + rng.choice("aeiou") for _ in range(3)) for _ in range(n))
    items = [(i, fresh(30)) for i in range(12)]
    words = items[1][1].split()
    edited = " ".join(w if k % 8 else "other" for k, w in enumerate(words))
    rows = [(i, fresh(300) + " " + (items[0][1] if i == 3 else edited if i == 4 else " ".join(words[:12]) if i == 5 else "") + " " + fresh(300)) for i in range(20)]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    b = spark.createDataFrame([*items, (None, "x"), (50, None), (51, "")], "item_id long, text string")
    found = {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(d, b).collect()}
    assert found == {(3, 0), (4, 1)}
    left = decontaminate.drop_contaminated(d, b)
    assert left.columns == d.columns and left.count() == 18
    assert decontaminate.contaminated(docs, b).count() == 0 and decontaminate.contaminated(none, b).count() == 0
    assert decontaminate.contaminated(d, b.limit(0)).count() == 0
    blocks = list(decontaminate.item_blocks(b, decontaminate.DecontamParams(block_items=5)))
    assert [len(x) for x in blocks] == [5, 5, 2]
    in_blocks = decontaminate.contaminated(d, b, decontaminate.DecontamParams(block_items=5)).collect()
    assert {(r["doc_id"], r["item_id"]) for r in in_blocks} == found


def longest_common(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        last = 0
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], last + 1 if x == y else max(row[j], row[j - 1])
    return row[-1]


def test_decontamination_recall_against_brute_force(spark):
    """Verbatim and paraphrased items of every length class, found as LCS and answer by brute force say."""
    rng = random.Random(21)
    vocabulary_ = ["".join(rng.choice("bcdfglmnprstv") + rng.choice("aeiou") for _ in range(rng.randrange(1, 4))) for _ in range(4000)]
    zipf = lambda n: rng.choices(vocabulary_, weights=[1 / (k + 3) for k in range(len(vocabulary_))], k=n)
    items, rows, planted = [], [], []
    for i in range(90):
        words = zipf([8, 12, 20, 35, 55][i % 5])
        items.append((i, " ".join(words)))
        share = [0.0, 0.2, 0.38][i % 3]
        answer = max(2, len(words) // 5)
        body = [w if k >= len(words) - answer or rng.random() > share else rng.choice(vocabulary_) for k, w in enumerate(words)]
        rows.append((i, " ".join(zipf(rng.randrange(30, 200)) + body + zipf(rng.randrange(30, 200)))))
        same = longest_common(words, body) / len(words)
        if same >= 0.6:
            planted.append((i, len(words), share))
    rows += [(1000 + k, " ".join(zipf(150))) for k in range(300)]
    found = {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    for n in (8, 12, 20, 35, 55):
        own = [p for p in planted if p[1] == n]
        hit = sum((i, i) in found for i, _, _ in own)
        assert hit >= 0.9 * len(own), (n, hit, len(own))
    verbatim = [i for i, _, s in planted if s == 0.0]
    assert all((i, i) in found for i in verbatim)
    clean = [x for x in found if x[0] >= 1000 and dict(items)[x[1]].count(" ") >= 19]
    assert not clean


def test_toxicity_on_held_out_rows(spark, none):
    rng = random.Random(6)
    bad = ["grumble", "snarl", "sneer"]
    rows, labels = [], []
    for i in range(900):
        t, toxic = prose(rng, 60), int(i % 8 == 0)
        if toxic:
            t = t.replace(" ", " " + rng.choice(bad) + " ", 3)
        rows.append((i, t)), labels.append((i, toxic))
    d = spark.createDataFrame([*rows, (None, "sneer snarl"), (2000, None), (2001, "")], "doc_id long, text string")
    lab = spark.createDataFrame([*labels, (None, 1), (5, None)], "doc_id long, toxic int")
    model = toxicity.train(d, lab)
    out = toxicity.score(d, model).where("doc_id < 900").toPandas()
    held = [zlib.crc32(str(i).encode()) % 3 == 1 for i in out["doc_id"]]
    right = ((out["doc_id"] % 8 == 0) == (out["predicted"] == 1))[held]
    assert right.mean() > 0.97 and out["score"].between(0, 1).all()
    assert toxicity.score(d, model).count() == 903
    assert toxicity.keep_clean(d, model).where("doc_id >= 2000").count() == 2
    untrained = toxicity.train(d, lab.limit(0))
    assert toxicity.score(d, untrained).where("predicted = 1").count() == 0 and toxicity.score(none, model).count() == 0


def test_ordinal_grades(spark, none):
    rng = random.Random(7)
    rows = []
    for i in range(600):
        g = i % 4
        rows.append((i, "".join(c if rng.random() > 0.08 * (3 - g) else rng.choice("#@%") for c in prose(rng, 80)), g))
    d = spark.createDataFrame(rows, "doc_id long, text string, grade int")
    model = quality.train(d, d.select("doc_id", "grade"))
    assert list(model.thresholds) == sorted(model.thresholds) and model.grades.tolist() == [0, 1, 2, 3]
    out = quality.grade(d, model).toPandas().merge(d.toPandas(), on="doc_id")
    held = out[[zlib.crc32(str(i).encode()) % 3 == 1 for i in out["doc_id"]]]
    assert (held["expected_grade"] - held["grade"]).abs().mean() < 0.4
    assert quality.grade(none, model).count() == 0
    one = quality.train(d, d.select("doc_id", F.lit(2).alias("grade")))
    assert quality.grade(d, one).where("expected_grade <> 2").count() == 0


def test_fingerprints(spark, docs, none):
    f = fingerprint.Fingerprinter()
    every = T.mix(T.stream(1, 6000))
    a = f.codes(np.unique(every[:4000]))
    b = f.codes(np.unique(np.concatenate([every[:2000], every[4000:]])))
    assert (f.unpack(f.pack(a)) == a).all() and abs(f.likeness(a, b) - 1 / 3) < 0.12
    assert f.likeness(None, None) == 1.0 and f.likeness(a, None) == 0.0
    rows = sorted(((r[0], r[1] or "") for r in docs.select("doc_id", "text").collect()), key=lambda r: (-(r[0] if r[0] is not None else -(1 << 63)), r[1]))
    want = sorted((str(i), len(t), hashlib.sha256((t[: len(t) - len(t) // 2] + rows[(k + 1) % len(rows)][1][: len(t) // 2]).encode()).hexdigest()) for k, (i, t) in enumerate(rows))
    got = sorted((str(r[0]), r[1], r[2]) for r in fingerprint.edited_likeness(docs).collect())
    assert got == want
    assert fingerprint.edited_likeness(none).count() == 0
    same = fingerprint.fingerprints(docs).where("doc_id in (0, 100)").select("fingerprint").distinct().count()
    assert same == 1


def test_new_pieces_do_not_copy_the_cached_ones():
    from tokenizers import Tokenizer

    lib, enc = Tokenizer.from_file(vocabulary()), Encoder(vocabulary())
    enc.quick_bits = 6  # most pieces find no room in the direct table
    enc.reset()
    texts = [" ".join(f"w{i * 7919 + j}é{chr(97 + j % 26)} naïve—{j}€" for j in range(200)) for i in range(30)]
    for at in (0, 10, 20, 0):
        assert [x.tolist() for x in enc.encode(texts[at : at + 10])] == [lib.encode(t, add_special_tokens=False).ids for t in texts[at : at + 10]]
    assert 0 < len(enc.keys) < enc.pieces == len(enc.keys) + int((enc.quick >= 0).sum()) and (np.diff(enc.keys) > 0).all()
    tables = [getattr(enc, n) for n in ("chars", "pool", "at", "size", "char_at", "char_size", "key_at")]
    assert enc.encode(["zyxwv"])[0].tolist() == lib.encode("zyxwv", add_special_tokens=False).ids
    assert all(t is getattr(enc, n) for t, n in zip(tables, ("chars", "pool", "at", "size", "char_at", "char_size", "key_at"), strict=True))


def test_packing_is_whole(spark, docs, none):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(vocabulary())
    p = packing.PackParams(vocabulary(), window=256)
    rows = packing.pack(docs, p).collect()
    by_seq = {}
    for r in rows:
        by_seq.setdefault(r["sequence_id"], []).append(r)
    for pieces in by_seq.values():
        at = 0
        for r in sorted(pieces, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 256
    for i, t in docs.where("doc_id is not null and doc_id <> 3").select("doc_id", "text").collect():
        own = sorted((r for r in rows if r["doc_id"] == i), key=lambda r: r["start"])
        ids = np.concatenate([np.frombuffer(r["tokens"], "<u4") for r in own]).tolist()
        assert ids == [*lib.encode(t or "", add_special_tokens=False).ids, 1]
    assert sum(256 - sum(r["length"] for r in s) for s in by_seq.values()) < 2 * 256
    assert packing.pack(none, p).count() == 0


def test_packing_ranks_by_all_terms():
    p = packing.PackParams(vocabulary())
    rng = np.random.default_rng(3)
    bags = [(np.sort(rng.choice(120, rng.integers(30, 90), replace=False)), None) for _ in range(60)]
    bags = [(t, rng.integers(1, 5, len(t))) for t, _ in bags]
    bags += [(np.arange(40), np.ones(40, np.int64)), (np.arange(30, 35), np.ones(5, np.int64))]  # the last shares the commonest terms only
    idf = np.zeros(p.buckets, np.float32)
    idf[:120] = np.linspace(4, 0.1, 120)
    mean = float(np.mean([c.sum() for _, c in bags]))
    index = packing.ShardIndex(bags, idf, mean, p)
    for d in (60, 0, 17):
        score = np.array([sum(idf[t] * f * (p.k1 + 1) / (f + p.k1 * (1 - p.b + p.b * c.sum() / mean)) for t, f in zip(terms, c) if t in bags[d][0]) for terms, c in bags])
        unused = np.ones(len(bags), bool)
        unused[d] = False
        found = index.neighbours(d, unused)
        assert set(found) == set(np.flatnonzero((score > 0) & unused))
        assert (np.diff(score[found]) < 1e-4).all()
    assert 61 in index.neighbours(60, np.arange(62) != 60)


def test_packing_index_without_used_documents_ranks_alike():
    p = packing.PackParams("", buckets=64)
    rng = np.random.default_rng(5)
    bags = [(np.unique(rng.integers(0, 64, 12)).astype(np.int32),) for _ in range(200)]
    bags = [(t, rng.integers(1, 4, len(t)).astype(np.int32)) for (t,) in bags]
    idf = rng.random(64).astype(np.float32)
    whole, index = packing.ShardIndex(bags, idf, 20.0, p), packing.ShardIndex(bags, idf, 20.0, p)
    unused = np.ones(200, dtype=bool)
    for left in (160, 140, 60, 3):
        unused[rng.permutation(np.flatnonzero(unused))[left:]] = False
        index.shrink(unused)
        assert left <= len(index.alive) <= max(left * 4 / 3, left + 1)
        for d in range(0, 200, 17):
            assert index.neighbours(d, unused).tolist() == whole.neighbours(d, unused).tolist()


def test_packing_follows_bm25_within_shards_dealt_by_content(spark):
    """Neighbours meet in a shard, and what follows a seed is the best unused document of it by brute force."""
    rng = random.Random(9)
    own = [" ".join(rng.choice(WORDS) + rng.choice(WORDS) + str(i) for _ in range(40)) for i in range(60)]
    texts = [own[i % 60] + " " + prose(rng, 30) for i in range(120)]  # i and i + 60 are neighbours
    table = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    p = packing.PackParams(vocabulary(), window=700, shard_rows=20)
    rows, idf, mean = packing.shard_order(table, p)
    order = [r["doc_id"] for r in rows.collect()]
    place = {d: k for k, d in enumerate(order)}
    assert sorted(order) == list(range(120))
    assert sum(abs(place[i] - place[i + 60]) == 1 for i in range(60)) >= 50  # dealt at random: about one
    data, offsets = T.utf8(pa.array(texts))
    t, at = packing._buckets(data, offsets, p)
    tf = np.array([np.bincount(t[a:b], minlength=p.buckets) for a, b in zip(at, at[1:])], float)
    df = (tf > 0).sum(0)
    assert np.allclose(idf, np.log1p((120 - df + 0.5) / (df + 0.5)), atol=1e-5) and mean == pytest.approx(tf.sum() / 120)
    weight = np.log1p((120 - df + 0.5) / (df + 0.5)) * tf * (p.k1 + 1) / (tf + p.k1 * (1 - p.b + p.b * 120 * tf.sum(1, keepdims=True) / tf.sum()))
    score = (tf > 0) @ weight.T  # seed, document
    total = [len(i) + 1 for i in Encoder(vocabulary()).encode(texts)]
    by_seq, left, followed = {}, list(total), 0
    for r in packing.pack(table, p).collect():
        by_seq.setdefault(r["sequence_id"], []).append((r["offset"], r["doc_id"], r["length"]))
    seen = {}
    for s in sorted(by_seq):
        for _, d, _ in by_seq[s]:
            seen.setdefault(s >> 40, set()).add(d)
    for s in sorted(by_seq):
        seed = None
        for _, d, n in sorted(by_seq[s]):
            if seed is None:
                seed = d
            elif len(seen[s >> 40]) <= p.shard_rows:  # one shard in this task
                assert score[seed, d] > max(score[seed, x] for x in seen[s >> 40] if left[x]) - 1e-3
                followed += 1
            left[d] -= n
    assert not any(left)


def test_packing_deals_a_large_group_of_copies_evenly(spark):
    rng = random.Random(4)
    texts = ["the same text again " * 5] * 90 + [prose(rng, 40) for _ in range(60)] + [None, ""]
    table = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    p = packing.PackParams(vocabulary(), window=64, shard_rows=8, task_bytes=2000)
    rows, _, _ = packing.shard_order(table, p)
    sizes = [r["n"] for r in rows.groupBy(F.spark_partition_id().alias("part")).agg(F.count("*").alias("n")).collect()]
    assert sum(sizes) == 152 and max(sizes) < 60
    assert packing.pack(table, p).agg(F.sum("length")).first()[0] == sum(len(i) + 1 for i in Encoder(vocabulary()).encode([t or "" for t in texts]))


def test_training_order_round_trip(spark, docs, none):
    for n in (1, 7, 1000):
        f = training_order.Feistel(n, 3)
        x = np.arange(n, dtype=np.uint64)
        assert sorted(f.forward(x).tolist()) == list(range(n)) and (f.inverse(f.forward(x)) == x).all()
    p = training_order.OrderParams(vocabulary(), length=64, shard_bytes=20_000)
    manifest = training_order.write(docs, p)
    rows = training_order.read(manifest, p).collect()
    assert manifest.count() > 1 and sorted(r["slot"] for r in rows) == list(range(len(rows)))
    enc = Encoder(vocabulary())
    want = sorted((str(i), k, ids[k * 64 : k * 64 + 64].astype("<u2").tobytes()) for i, t in docs.select("doc_id", "text").collect() for ids in [np.append(enc.encode([t or ""])[0], 1)] for k in range(-(-len(ids) // 64)))
    assert sorted((str(r["doc_id"]), r["seq_no"], bytes(r["ids"])) for r in rows) == want
    assert all(r["slot"] == r["shard"] * p.shard_records + r["byte_offset"] // p.stride for r in rows)
    assert manifest.where(f"records < {p.shard_records}").count() <= 1
    huge = spark.createDataFrame([(x, "a b") for x in (-(1 << 62), 5, (1 << 62) + 11, (1 << 63) - 1)], "doc_id long, text string")
    again = training_order.read(training_order.write(huge, p), p).collect()
    assert sorted(r["slot"] for r in again) == [0, 1, 2, 3] and len({r["doc_id"] for r in again}) == 4
    later = training_order.read(manifest, p, from_slot=100).collect()
    assert sorted(r["slot"] for r in later) == list(range(100, len(rows)))
    assert training_order.read(training_order.write(none, p), p).count() == 0


def test_warc_round_trip(spark):
    rows = [(1, "u1", "<p>a</p>"), (2, "u2", "<p>a</p>"), (3, None, None), (4, "u\n4", ""), (5, "u5", "é" * 5000), (None, "u6", "<p>a</p>"), (2, "u2", "<p>a</p>")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    index = warc.write_archives(pages)
    out = {(r["page_id"], r["url"]): r for r in warc.read_records(index).collect()}
    assert out[1, "u1"]["record_type"] == "response" and out[2, "u2"]["refers_to"] == 1 and out[4, "u%0A4"]["refers_to"] == 3
    assert bytes(out[5, "u5"]["payload"]) == ("é" * 5000).encode() and out[5, "u5"]["payload_bytes"] == 10000
    assert out[None, "u6"]["record_type"] == "response"
    assert index.count() == 7 and warc.read_records(index.where("page_id = 5")).count() == 1
    assert warc.read_records(warc.write_archives(pages.limit(0))).count() == 0
    large = warc.read_records(warc.write_archives(pages, warc.WarcParams(least=100))).where("record_type = 'revisit'").count()
    assert large == 0


def cheapest(roles, p):
    """Least repair cost by search over legal outputs, written apart from the operator."""
    from functools import lru_cache

    known = ("system", "user", "assistant")
    given = [(r or "").strip().lower() for r in roles]
    given = [r if r in known else None for r in given]
    follow = {None: ("system", "user"), "system": ("user",), "user": ("assistant",), "assistant": ("user",)}

    @lru_cache(None)
    def rest(i, last):
        """From turn i on, after an output that ends with ``last``; empty turns may come in anywhere."""
        options = [0.0] if i == len(given) and last == "assistant" else []
        seen, wave, paid = {last}, [last], 0.0
        while wave:  # insert 0, 1, 2 ... empty turns, then take turn i or stop
            for state in wave:
                if i == len(given):
                    if state == "assistant":
                        options.append(paid)
                    continue
                for role in known:
                    wrong = 0.0 if given[i] == role else p.relabel
                    if role in follow[state]:
                        options.append(paid + wrong + rest(i + 1, role))
                    if paid == 0 and state == role:
                        options.append(p.merge + wrong + rest(i + 1, role))
            paid += p.insert
            wave = [x for x in {y for z in wave for y in follow[z] if y != "system"} if x not in seen]
            seen |= set(wave)
        return min(options)

    for i in range(len(given), 0, -1):
        for last in (None, *known):
            rest(i, last)
    return rest(0, None)


@pytest.mark.parametrize("tasks", ["2", "7"])
def test_chat_repair(spark, tasks):
    p = chat.ChatParams()
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", tasks)
    try:
        _chat_repair(spark, p)
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def _chat_repair(spark, p):
    rows = [(1, 0, "user", "a"), (1, 1, "assistant", "b"), (2, 0, "assistant", "x"), (2, 1, "user", "y"), (3, 0, "user", "a"), (3, 1, "user", None), (3, 2, "bot", "c"), (4, 0, None, None), (None, 0, "user", "q"), (5, None, "system", "s"), (5, 1, "user", "u"), (5, 2, "assistant", "v")]
    rows += [(9, i, "user" if i % 2 == 0 else "assistant", f"t{i}") for i in range(400)] + [(9, 400, "user", "last"), (9, 7, "user", "twin"), (9, 7, "user", "twin")]
    rng = random.Random(2)
    rows += [(20 + c, i, rng.choice(["user", "assistant", "system", "User ", "tool", None]), "w" * rng.randrange(3)) for c in range(25) for i in range(rng.randrange(1, 9))]
    rows = [(*r, "x", 1) for r in rows]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, part string, position int")
    out = chat.format_conversations(turns, p).collect()
    cost = {"keep": 0.0, "relabel": p.relabel, "merge": p.merge, "insert": p.insert}
    for conv in {r[0] for r in rows}:
        own = sorted((r for r in out if r["conv_id"] == conv), key=lambda r: (r["part"], r["position"]))
        seq = [r["role"] for r in own if r["action"] != "merge"]
        seq = seq[1:] if seq[0] == "system" else seq
        assert seq == ["user", "assistant"] * (len(seq) // 2), conv
        body = "".join(r["rendered"] for r in own)
        assert body.count("<|end|>") == sum(r["action"] != "merge" for r in own)
        given = sorted((r for r in rows if r[0] == conv), key=lambda r: (r[1] is not None, r[1] or 0, r[2] or "", r[3] or ""))
        paid = sum(cost[r["action"]] + (p.relabel if r["action"] == "merge" and chat.Repair.code(r["source_role"]) != chat.ROLES.index(r["role"]) + 1 else 0) for r in own)
        assert paid == pytest.approx(cheapest([r[2] for r in given], p)), conv
    assert chat.format_conversations(turns.limit(0)).count() == 0


def test_fingerprints_from_their_definition(spark, docs):
    """Fingerprints and both likenesses recomputed one bin at a time."""
    p = fingerprint.FingerprintParams()
    seeds = T.stream(211, p.bins)
    one = lambda x: int(T.mix(np.array([x % (1 << 64)], dtype=np.uint64))[0])
    shift = 64 - (p.bins.bit_length() - 1)

    def codes(text):
        s = next(T.shingle_sets(pa.array([text]), p.shingle))
        low = {}
        for h in (one(int(x) ^ 0xC2B2AE3D27D4EB4F) for x in s):
            low[h >> shift] = min(low.get(h >> shift, 1 << 64), h)
        out = []
        for k in range(p.bins if low else 0):
            at, attempt = k, 0
            while at not in low:
                at = one(int(seeds[k]) + attempt * 0x9E3779B97F4A7C15) >> shift
                attempt += 1
                if len(low) == 1:
                    at = next(iter(low))
            out.append(one(low[at]) % (1 << p.bits))
        return out

    def likeness(a, b):
        if not a or not b:
            return float(not a and not b)
        agree = sum(x == y for x, y in zip(a, b)) / p.bins
        return min(1.0, max(0.0, (agree - 2**-p.bits) / (1 - 2**-p.bits)))

    some = docs.where("doc_id is not null and doc_id <> 3 and doc_id < 108")
    rows = sorted(((r[0], r[1] or "") for r in some.select("doc_id", "text").collect()), reverse=True)
    got = {r["doc_id"]: r for r in fingerprint.edited_likeness(some).collect()}
    for k, (i, t) in enumerate(rows):
        following = rows[(k + 1) % len(rows)][1]
        half = len(t) // 2
        own, edit, nxt = codes(t), codes(t[: len(t) - half] + following[:half]), codes(following)
        assert got[i]["near_edited"] == pytest.approx(likeness(own, edit)) and got[i]["near_next"] == pytest.approx(likeness(own, nxt)), i
        hexed = "".join(f"{x:x}" for x in own)
        assert got[i]["fingerprint"] == hexed and got[i]["edited_fingerprint"] == "".join(f"{x:x}" for x in edit)


def test_texts_beyond_one_slice(spark):
    """A text of over a megabyte, cut into slices on the way, counts to its last word."""
    rng = random.Random(30)
    body = prose(rng, 250_000)
    passage = "\n" + " ".join(rng.choice(WORDS) + str(rng.randrange(99)) for _ in range(40)) + ".\n" + prose(rng, 30) + "\n"
    item = " ".join(rng.choice(WORDS) + rng.choice(WORDS) for _ in range(30))
    texts = [body + passage + item, passage + prose(rng, 20), body[:-100] + " zz" + passage, "short text"]
    assert len(texts[0]) > T.SLICE
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    near = {r["doc_id"]: r for r in neardup.near_duplicates(d).collect()}
    assert [near[i]["n_shingles"] for i in range(4)] == [len(shingle_set(t, 5)) for t in texts]
    assert near[2]["component_id"] == 0 and near[1]["component_id"] == 1
    out = {r["doc_id"]: r["text"] for r in sentences.remove_repeated_spans(d).collect()}
    assert passage.strip() not in out[1] and passage.strip() in out[0] and out[3] == texts[3]
    b = spark.createDataFrame([(7, item)], "item_id long, text string")
    assert {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(d, b).collect()} == {(0, 7)}
    own = Encoder(vocabulary()).encode(texts)
    packed = packing.pack(d, packing.PackParams(vocabulary())).groupBy("doc_id").agg(F.sum("length").alias("n")).collect()
    assert {r["doc_id"]: r["n"] for r in packed} == {i: len(t) + 1 for i, t in enumerate(own)}
    op = training_order.OrderParams(vocabulary())
    read = training_order.read(training_order.write(d, op), op).groupBy("doc_id").agg(F.sum("length").alias("n")).collect()
    assert {r["doc_id"]: r["n"] for r in read} == {i: len(t) + 1 for i, t in enumerate(own)}
    assert {r["doc_id"]: r["n_chars"] for r in fingerprint.edited_likeness(d).collect()} == {i: len(t) for i, t in enumerate(texts)}
    labels = spark.createDataFrame([(i, i % 2) for i in range(4)], "doc_id long, toxic int")
    assert toxicity.score(d, toxicity.train(d, labels)).count() == 4
    graded = quality.grade(d, quality.train(d, labels.withColumnRenamed("toxic", "grade")))
    assert graded.count() == 4 and graded.where("expected_grade is null").count() == 0


def test_quality_on_hard_rows(spark, docs, none):
    ratings = spark.createDataFrame([(0, 1), (1, 2), (2, 1), (102, 2), (103, 1), (None, 2), (4, None)], "doc_id long, grade int")
    model = quality.train(docs, ratings)
    out = quality.grade(docs, model)
    assert out.count() == docs.count() and out.where("expected_grade between 1 and 2").count() == docs.count()
    assert quality.grade(none, model).count() == 0
    untrained = quality.train(docs, ratings.limit(0))
    assert quality.grade(docs, untrained).count() == docs.count()


def test_conversion_of_pages_with_clashing_columns(spark):
    pages = spark.createDataFrame([(1, "u", "<p>" + "x" * 2_000_000 + "</p>", "d", 1, "f"), (2, None, None, "d", 1, "f")], "page_id long, url string, html string, digest string, first int, refers_to string")
    out = {r["page_id"]: r for r in warc.read_records(warc.write_archives(pages)).collect()}
    assert out[1]["payload_bytes"] == 2_000_007 and out[2]["payload_bytes"] == 0


@pytest.mark.parametrize("stage", ["toxicity", "near_dedup", "substring_dedup", "decontamination", "packing"])
def test_pipeline_stage_on_hard_rows(spark, tmp_path, docs, none, stage):
    import corpus_pipeline

    d = str(tmp_path)
    spark.createDataFrame([(i, int(i % 5 == 0)) for i in range(30)], "doc_id long, toxic int").write.parquet(f"{d}/labels.parquet")
    items = [r["text"][:200] for r in docs.where("doc_id in (7, 9)").collect()]
    spark.createDataFrame(list(enumerate(items)), "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    run = dict(corpus_pipeline.STAGES)[stage]
    given = [r["doc_id"] for r in docs.collect()]
    out = run(spark, docs, d)
    rows = out.collect()
    left = [r["doc_id"] for r in rows]
    if stage != "packing":
        assert out.columns == docs.columns
    if stage == "near_dedup":
        assert 100 not in left and 101 not in left and left.count(3) == 1 and {0, 102, 103, 104} <= set(left) and left.count(None) == 2
    if stage == "substring_dedup":
        assert sorted(map(str, left)) == sorted(map(str, given))
        assert all((r["n_chars"] is None) if r["text"] is None else r["n_chars"] == len(r["text"]) for r in rows)
        assert {r["text"] for r in rows if r["doc_id"] == 100} == {""}
    if stage == "decontamination":
        assert set(given) - set(left) == {7, 9}
    if stage == "toxicity":
        assert {102, 103, None} <= set(left)
    if stage == "packing":
        assert {r["doc_id"] for r in rows} == set(given) and all(0 <= r["offset"] and r["offset"] + r["length"] <= 2048 for r in rows)
    assert run(spark, none, d).count() == 0


def test_pipeline_on_hard_rows(spark, tmp_path, docs):
    import corpus_pipeline

    d = str(tmp_path)
    docs.select("doc_id", "text", "lang", "source", "n_chars").write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(1, 1), (2, 0)], "doc_id long, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(1, "some words that occur nowhere else at all")], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    out = corpus_pipeline.run(spark, d)
    assert out.count() > 0 and [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "near_dedup", "substring_dedup", "decontamination", "packing"]


def test_packing_keys_are_weighed_by_all_documents(spark):
    from blockgraph.llm import packing
    from blockgraph.llm.queries import vocabulary

    p = packing.PackParams(vocabulary())
    docs = spark.createDataFrame([(i, "common words here") for i in range(5000)] + [(None, "common other"), (9999, None)], "doc_id long, text string")
    df, n, totals = packing.statistics(docs, p)
    assert n == 5002 and sorted(df[df > 0].tolist()) == [1, 5000, 5000, 5001] and totals[1] == 15002
    assert not hasattr(p, "fit_rows")


def test_latent_index_is_fitted_on_every_text(spark, monkeypatch):
    """The decomposition gets all rows, those without an id too, and equals that of the whole matrix."""
    rng = random.Random(33)
    fresh = lambda n: " ".join("".join(rng.choice("bcdfglmnprst") + rng.choice("aeiou") for _ in range(3)) for _ in range(n))
    item = fresh(30)
    rows = [(i if i % 3 else None, fresh(640) + (" " + item if i == 3 else "")) for i in range(40)]
    d = spark.createDataFrame([*rows, (100, None), (101, "")], "doc_id long, text string")
    p = decontaminate.DecontamParams(terms=512, rank=24, skip=2)
    assert not hasattr(p, "fit_rows")
    fitted = []
    whole = decontaminate.randomised_svd
    monkeypatch.setattr(decontaminate, "FLUSH", 50)
    monkeypatch.setattr(decontaminate, "randomised_svd", lambda docs, idf, p: fitted.append((docs.count(), idf, whole(docs, idf, p))) or fitted[-1][2])
    found = decontaminate.contaminated(d, spark.createDataFrame([(7, item)], "item_id long, text string"), p).collect()
    assert [(r["doc_id"], r["item_id"]) for r in found] == [(None, 7)]
    (n, idf, (_, v, mean)), passages = fitted[0], []
    for _, text in rows:
        _, t, _ = decontaminate._terms(np.frombuffer(text.encode(), np.uint8), np.array([0, len(text)]), p)
        passages += [np.bincount(t[k : k + 64], minlength=p.terms) * idf for k in range(0, len(t), 64)]
    a = np.array(passages)
    assert n == 42 and np.allclose(mean, a.mean(axis=0), rtol=1e-4, atol=1e-6)
    sketch = a.T @ (a @ np.random.default_rng(p.seed).standard_normal((p.terms, p.width)).astype(np.float32))
    basis, _ = np.linalg.qr(sketch)
    assert np.allclose(basis @ (basis.T @ v), v, atol=1e-3) and np.allclose(v.T @ v, np.eye(v.shape[1]), atol=1e-3)


@pytest.mark.parametrize("texts", [1, 2, 6, 12, 30])
def test_decontamination_of_few_or_uniform_texts(spark, texts):
    """Too few directions for a latent space: every window is looked at."""
    rng = random.Random(texts)
    fresh = lambda n: " ".join("".join(rng.choice("bcdfglmnprst") + rng.choice("aeiou") for _ in range(3)) for _ in range(n))
    item, words = fresh(20), fresh(20).split()
    edited = " ".join("other" if k in (2, 7, 11) else w for k, w in enumerate(words))
    b = spark.createDataFrame([(7, item), (8, " ".join(words)), (9, fresh(20))], "item_id long, text string")
    own = [(i, fresh(25) + " " + (item if i == 0 else edited if i == 1 else "") + " " + fresh(25)) for i in range(texts)]
    same = [(i, item) for i in range(texts)]
    pairs = lambda rows: {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(spark.createDataFrame(rows, "doc_id long, text string"), b).collect()}
    assert pairs(own) == ({(0, 7), (1, 8)} if texts > 1 else {(0, 7)})
    assert pairs(same) == {(i, 7) for i in range(texts)}


def test_leaks_without_an_id_are_dropped(spark):
    """Rows without an id are checked too; of rows with one id only the one that holds an item goes."""
    rng = random.Random(34)
    fresh = lambda n: " ".join("".join(rng.choice("bcdfglmnprst") + rng.choice("aeiou") for _ in range(3)) for _ in range(n))
    items = [fresh(30), fresh(40)]
    rows = [(i, fresh(300)) for i in range(20)] + [(None, fresh(90) + " " + items[0]), (None, fresh(90)), (3, fresh(90) + " " + items[1]), (50, None), (None, None), (51, "")]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    b = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    for one in (decontaminate.DecontamParams(), decontaminate.DecontamParams(block_items=1)):
        left = decontaminate.drop_contaminated(d, b, one)
        assert left.columns == d.columns
        assert sorted(map(str, (tuple(r) for r in left.collect()))) == sorted(str(r) for k, r in enumerate(rows) if k not in (20, 22))
