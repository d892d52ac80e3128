"""Each operator against brute force, round trips or held-out accuracy, and on odd inputs."""

import random
import re
import time

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from eonseek.llm import bpe, decontaminate, fingerprints, html_extract, language_id, minhash_dedup, packing, queries, sharding, suffix_dedup, token_counts
from eonseek.llm._text import span_hashes, text_buffers, words

DOCS = "doc_id long, text string, lang string, source string, n_chars long, bucket int, shard string, piece string"


def table(spark, rows):
    """(id, text) rows with columns that clash with operators' outputs."""
    return spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t), 1, "x", "y") for i, t in rows], DOCS)


ODD = [(1, None), (2, ""), (3, "  "), (None, "null id here"), (4, "same words again"), (4, "same words again"), (5, "same words again"), (6, "!!! ???"), (7, "é ü ß " * 3000)]


@pytest.fixture(scope="module")
def corpus(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


# ---------------------------------------------------------------- text


def test_words_and_hashes_ignore_place():
    data, offsets = text_buffers(pa.array(["ab cd", None, "", "cd", "x" * 3_000_000 + " ab", "été ab"]))
    start, end, first = words(data, offsets)
    assert np.diff(first).tolist() == [2, 0, 0, 1, 2, 2]
    h = span_hashes(data, start, end)
    assert h[1] == h[2] and h[0] == h[4] == h[6] and len(set(h.tolist())) == 4


# ---------------------------------------------------------------- 1 packing


def test_packing_round_trip(spark, corpus):
    coder = bpe.load(bpe.default_vocabulary())
    got = {}
    for r in packing.pack(corpus, max_length=256).orderBy("doc_id", "piece").collect():
        assert r.length == 2**r.bucket == len(r.tokens) <= 256
        assert r.start == len(got.get(r.doc_id, []))
        got.setdefault(r.doc_id, []).extend(r.tokens)
    for r in corpus.collect():
        assert got[r.doc_id] == coder.encode(r.text).tolist()


def test_packing_odd(spark):
    got = packing.pack(table(spark, ODD)).collect()
    assert {r.doc_id for r in got} == {3, None, 4, 5, 6, 7} and sum(r.length for r in got if r.doc_id == 4) == 2 * sum(r.length for r in got if r.doc_id == 5)
    assert packing.pack(table(spark, [])).count() == 0
    assert packing.decompose(13, 4).tolist() == [4, 4, 4, 1] and packing.decompose(7, 8).tolist() == [4, 2, 1] and packing.decompose(8, 8).tolist() == [8]
    with pytest.raises(ValueError):
        packing.pack(table(spark, []), max_length=12)


#: Ten million characters each that no tokenizer's pattern or regular expression may stumble over.
HUGE = [" " * 10_000_000, "\n" * 10_000_000, "a" * 10_000_000, "<svg " * 1_000_000, "word" + " " * 2_000_000 + "word"]


def test_white_space_by_rule_equals_the_pattern(monkeypatch):
    coder, rng = bpe.load(bpe.default_vocabulary()), random.Random(1)
    monkeypatch.setattr(bpe, "RUN", 4)
    monkeypatch.setattr(bpe, "_BLOCK", re.compile(f"[{bpe._WHITE}]{{2}}"))
    monkeypatch.setattr(bpe, "_LONG", re.compile(f"[{bpe._WHITE}]{{4,}}"))
    white, other = "\t\n\r \x0b\x0c\x85\xa0\u3000\u2003", ["a", "'s", "7", "!", "\x1c", "\u200b", "\u65e5"]
    for _ in range(3000):
        text = "".join(rng.choice(other) if rng.random() < 0.5 else rng.choice(white) * rng.randint(1, 9) for _ in range(rng.randint(1, 14)))
        assert coder.tokens(text) == coder.core.encode_ordinary(text), repr(text)


def test_huge_texts_are_packed_and_counted(spark):
    coder = bpe.load(bpe.default_vocabulary())
    want = [coder.count(t) for t in HUGE]
    assert want[0] == 10_000_000 and all(want)
    for i, (t, n) in enumerate(zip(HUGE, want, strict=True)):
        docs = table(spark, [(i, t)])
        assert packing.pack(docs).agg(F.sum("length")).first()[0] == n
    some = [HUGE[1], "b" * 1_000_000, HUGE[4]]
    assert [r.n_tokens for r in token_counts.count_tokens(table(spark, list(enumerate(some)))).orderBy("doc_id").collect()] == [coder.count(t) for t in some]


def test_buckets_on_disk(spark, corpus, tmp_path):
    packed = packing.pack(corpus)
    packing.write_buckets(packed, str(tmp_path / "b"))
    back = spark.read.parquet(str(tmp_path / "b"))
    sizes = {r.bucket: (r.sequences, r.tokens) for r in packing.bucket_sizes(back).collect()}
    assert sizes == {r.bucket: (r.sequences, r.tokens) for r in packing.bucket_sizes(packed).collect()}
    assert all(tokens == sequences << bucket for bucket, (sequences, tokens) in sizes.items())


# ---------------------------------------------------------------- 2 sharding


def test_sharding_is_contiguous_and_balanced(spark, corpus, duck):
    got = sorted((r.doc_id, r.bytes, r.start_byte, r.shard) for r in sharding.assign_shards(corpus, target_bytes=50_000, parts=7).collect())
    total, at = sum(r[1] for r in got), 0
    n = max(1, -(-total // 50_000))
    for _, size, start, shard in got:
        assert start == at and shard == min(start * n // total, n - 1)
        at += size
    sql = sharding.ORACLE.replace(str(sharding.TARGET_BYTES), "50000")
    assert sorted(duck.sql(sql).fetchall()) == got


def test_sharding_odd(spark, tmp_path):
    got = sharding.assign_shards(table(spark, ODD), n_shards=3).collect()
    assert len(got) == len(ODD) and sorted(r.start_byte for r in got)[0] == 0
    assert sharding.assign_shards(table(spark, [])).count() == 0
    assert [r.shard for r in sharding.assign_shards(table(spark, [(1, None), (2, "")])).collect()] == [0, 0]
    docs = spark.createDataFrame([(i, "x" * 100) for i in range(40)], "doc_id long, text string")
    sharding.write_shards(docs, str(tmp_path / "s"), target_bytes=1000)
    back = spark.read.parquet(str(tmp_path / "s"))
    assert back.count() == 40 and back.select("shard").distinct().count() == 4
    sharding.write_shards(table(spark, ODD), str(tmp_path / "o"), target_bytes=1000)
    assert spark.read.parquet(str(tmp_path / "o")).count() == len(ODD)


def test_ids_that_are_no_numbers(spark):
    docs = spark.createDataFrame([("x7", "some words here"), ("8", "other words here")], "doc_id string, text string")
    assert {r.doc_id for r in packing.pack(docs).collect()} == {None, 8} == {r.doc_id for r in sharding.assign_shards(docs).collect()}


# ---------------------------------------------------------------- 3 token counts


def test_token_counts_exact(spark, corpus):
    coder = bpe.load(bpe.default_vocabulary())
    got = {r.doc_id: r.n_tokens for r in token_counts.count_tokens(corpus, chunk_chars=300, overlap_chars=40).collect()}
    assert got == {r.doc_id: coder.count(r.text) for r in corpus.collect()}


def test_token_counts_widen_and_odd(spark):
    coder = bpe.load(bpe.default_vocabulary())
    rng = random.Random(1)
    hard = ["7" * 5000, "a" * 4000, "日本語" * 900, " " * 3000, "\n" * 500 + "x y" * 800, "".join(rng.choice("ab 1'.\n\té") for _ in range(6000)), "don't we'll " * 500]
    rows = ODD + [(100 + i, t) for i, t in enumerate(hard)] + [(100, hard[0])]
    got = sorted((r.doc_id or -1, r.n_tokens) for r in token_counts.count_tokens(table(spark, rows), chunk_chars=256, overlap_chars=16).collect())
    assert got == sorted((i or -1, coder.count(t or "")) for i, t in rows)
    assert token_counts.count_resynced(hard[0], coder, 256, 16)[1] > 0
    for t in hard:
        assert token_counts.count_resynced(t, coder, 256, 16)[0] == coder.count(t)
    assert token_counts.count_tokens(table(spark, [])).count() == 0


# ---------------------------------------------------------------- 4 decontamination


def naive_distance(item, text):
    row = [0] * (len(text) + 1)
    for i, c in enumerate(item, 1):
        new = [i]
        for j, d in enumerate(text, 1):
            new.append(min(row[j - 1] + (c != d), row[j] + 1, new[-1] + 1))
        row = new
    return min(row)


def test_myers_equals_dynamic_programming():
    rng = random.Random(2)
    for _ in range(200):
        item, text = ("".join(rng.choice("abc ") for _ in range(n)) for n in (rng.randint(1, 90), rng.randint(0, 120)))
        assert decontaminate.best_distance(decontaminate.masks(item), len(item), text) == naive_distance(item, text)


def test_matcher_misses_nothing_within_budget():
    rng = random.Random(3)
    item = "".join(rng.choice("abcdefgh ") for _ in range(120))
    m = decontaminate.Matcher([(9, item)], 0.08)
    norm = decontaminate.normalise(item)
    for _ in range(200):
        edited = list(norm)
        for _ in range(rng.randint(0, 14)):
            at = rng.randrange(len(edited))
            edited[at : at + 1] = rng.choice([[], ["z"], [edited[at], "q"]])
        text = "some words before " + "".join(edited) + " and after"
        want = naive_distance(norm, decontaminate.normalise(text))
        assert m.find(text) == ([(9, want)] if want <= decontaminate.budget(len(norm), 0.08) else [])


def test_decontamination_against_brute_force(spark, corpus, sf):
    items = spark.read.parquet(f"{sf}/benchmark.parquet")
    got = sorted(map(tuple, decontaminate.contaminated(corpus, items).collect()))
    pairs = [(i.item_id, decontaminate.normalise(i.text)) for i in items.collect()]
    exact = {(d.doc_id, i) for d in corpus.collect() for i, t in pairs if t in decontaminate.normalise(d.text)}
    assert exact and exact == {(d, i) for d, i, x in got if x == 0}
    kept = {r.doc_id for r in decontaminate.drop_contaminated(corpus, items).collect()}
    assert kept == {r.doc_id for r in corpus.collect()} - {d for d, _, _ in got}
    split = decontaminate.contaminated(corpus, items, max_item_bytes=2000)
    assert sorted(map(tuple, split.collect())) == got


def test_decontamination_odd(spark):
    bench = spark.createDataFrame([(1, "same words again"), (1, "same words again"), (2, None), (3, ""), (None, "x"), (4, "??")], "item_id long, text string")
    got = sorted((r.doc_id, r.item_id, r.distance) for r in decontaminate.contaminated(table(spark, ODD), bench).collect())
    assert got == [(4, 1, 0), (4, 1, 0), (5, 1, 0)]
    assert decontaminate.contaminated(table(spark, []), bench).count() == 0
    assert decontaminate.contaminated(table(spark, ODD), bench.where("item_id > 9")).count() == 0
    assert decontaminate.drop_contaminated(table(spark, ODD), bench).count() == 6


def test_inexact_hits_against_brute_force(spark, corpus, sf):
    """Documents, some holding items with edits, with every item, by the distance over whole texts alone."""
    items = [(r.item_id, decontaminate.normalise(r.text)) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    rng, made = random.Random(8), [(r.doc_id, r.text) for r in corpus.where("n_chars BETWEEN 100 AND 600").limit(30).collect()]
    for k, (_, item) in enumerate(items[:20]):
        edited = list(item)
        for _ in range(k % 7 + len(item) // 30):
            edited[rng.randrange(len(edited))] = rng.choice(["", "z", "qq"])
        made.append((5000 + k, made[k][1] + " " + "".join(edited) + " " + made[k + 5][1]))
    docs = table(spark, made)
    want = set()
    for r in docs.collect():
        text = decontaminate.normalise(r.text)
        for item_id, item in items:
            k = decontaminate.budget(len(item))
            d = decontaminate.best_distance(decontaminate.masks(item), len(item), text)
            if d <= k:
                want.add((r.doc_id, item_id, d))
    got = {tuple(r) for r in decontaminate.contaminated(docs, spark.read.parquet(f"{sf}/benchmark.parquet")).collect()}
    assert got == want and any(d for *_, d in want)


@pytest.mark.parametrize("most", [decontaminate.MAX_ITEM_BYTES, 60])
def test_items_of_two_texts_give_one_row(spark, most):
    bench = spark.createDataFrame([(1, "the quick brown fox jumps over the lazy dog"), (1, "the quick brown fox jumps over the lazy dig"), (2, "nobody expects the answer to be here")], "item_id long, text string")
    docs = table(spark, [(1, "see: the quick brown fox jumps over the lazy dog."), (2, "the quick brown fox jumps over a lazy dig")])
    got = sorted(map(tuple, decontaminate.contaminated(docs, bench, max_item_bytes=most).collect()))
    assert got == [(1, 1, 0), (2, 1, 3)] and decontaminate.drop_contaminated(docs, bench, max_item_bytes=most).count() == 0


# ---------------------------------------------------------------- 5 language ID


def test_language_id_equals_plain_compression(spark, corpus):
    """Brute force: a compressor made anew for each block and language, the smallest total, and the margin by hand."""
    import zstandard

    dicts = language_id.train(corpus)
    got = {r.doc_id: r for r in language_id.identify(corpus, dicts).collect()}
    for r in corpus.limit(60).collect():
        data, total = language_id.normalise(r.text), {}
        for lang, body in dicts.items():
            d = zstandard.ZstdCompressionDict(body, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            total[lang] = sum(len(zstandard.ZstdCompressor(level=language_id.LEVEL, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False).compress(data[i : i + language_id.BLOCK_BYTES])) for i in range(0, len(data), language_id.BLOCK_BYTES))
        order = sorted(total, key=lambda k: (total[k], k))
        margin = round((total[order[1]] - total[order[0]]) / total[order[0]], 6)
        assert (got[r.doc_id].language, got[r.doc_id].margin, got[r.doc_id].accepted) == (order[0], margin, margin >= language_id.MIN_MARGIN)


def test_language_id_accuracy(spark, corpus):
    dicts = language_id.train(corpus)
    assert set(dicts) == {"de", "en", "es", "fr"} and all(len(d) <= language_id.DICT_BYTES for d in dicts.values())
    got = {r.doc_id: r for r in language_id.identify(corpus, dicts).collect()}
    rows = corpus.where("n_chars > 200").collect()
    assert np.mean([got[r.doc_id].language == r.lang for r in rows]) > 0.95
    assert np.mean([got[r.doc_id].accepted for r in rows]) > 0.97
    kept = language_id.keep_identified(corpus, dicts)
    assert kept.columns == corpus.columns and {r.doc_id for r in kept.collect()} == {i for i, r in got.items() if r.accepted}


def test_language_id_odd(spark):
    dicts = {"a": b"same words again and again", "b": b"autre chose encore ici"}
    got = {r.doc_id: r for r in language_id.identify(table(spark, ODD), dicts).collect()}
    assert got[1].language is None and not got[2].accepted and got[6].language is None and got[4].language == "a"
    assert language_id.decide([5, 5], ["a", "b"], 0.0) == ("a", 0.0, False) and language_id.decide([5], ["a"], 0.1) == ("a", 1.0, True)
    assert language_id.train(table(spark, [])) == {} and language_id.identify(table(spark, ODD), {}).where("accepted").count() == 0
    assert language_id.identify(table(spark, []), dicts).count() == 0


def test_language_id_dictionary_has_every_sampled_text(spark):
    words = ["".join("abcdefghij"[int(c)] for c in f"{i:03}") for i in range(300)]
    dicts = language_id.train(table(spark, [(i, f"{w} {'zyxw ' * (2 if i % 3 else 200)}") for i, w in enumerate(words)]))
    assert all(w.encode() in dicts["en"] for w in words) and len(dicts["en"]) <= language_id.DICT_BYTES
    shares = language_id._shares([b"a" * 100, b"b", b"c" * 50], 62)
    assert [len(x) for x in shares] == [30, 1, 29] and len(b" ".join(shares)) == 62


def test_kept_documents_have_the_language_decided(spark, corpus):
    dicts = language_id.train(corpus)
    want = {r.doc_id: r.language for r in language_id.identify(corpus, dicts).where("accepted").collect()}
    wrong = corpus.withColumn("lang", F.lit("xx"))
    kept = language_id.keep_identified(wrong, dicts)
    assert kept.dtypes == wrong.dtypes and {r.doc_id: r.lang for r in kept.collect()} == want
    assert {r.doc_id for r in language_id.keep_identified(wrong.drop("lang"), dicts).collect()} == want.keys()


# ---------------------------------------------------------------- 6 near-duplicates


def brute_pairs(signed, least):
    out = {}
    for i, (a, x) in enumerate(signed):
        for b, y in signed[:i]:
            n = sum(p == q for p, q in zip(x, y, strict=True))
            if n >= least and a != b:
                k = (min(a, b), max(a, b))
                out[k] = max(n, out.get(k, 0))
    return out


def test_near_pairs_equal_brute_force(spark, corpus):
    docs = corpus.select("doc_id", "text")
    extra = [(10_000 + i, " ".join(("changed" if (j * 7 + i) % 41 == 0 else w) for j, w in enumerate(r.text.split()))) for i, r in enumerate(docs.where("length(text) > 400").limit(25).collect() * 2)]
    docs = docs.unionByName(spark.createDataFrame(extra, "doc_id long, text string"))
    signed = [(r.doc_id, r.sig) for r in minhash_dedup.sign(docs).collect()]
    got = {(r.doc_a, r.doc_b): r.matches for r in minhash_dedup.expand_pairs(minhash_dedup.near_pairs(docs)).collect()}
    assert len(got) > 25 and got == brute_pairs(signed, minhash_dedup.MIN_MATCHES)


def near_texts():
    """Rows whose ids repeat with other texts, equal and near ones, and texts that differ but sign alike."""
    word = lambda c, n, bad=(): " ".join("zz" if i in bad else f"{c}{i}" for i in range(n))
    x, y, u, v = word("a", 90), word("a", 90, (40,)), word("b", 90), word("b", 90, (20, 70))
    return [(5, x), (7, x.upper()), (8, x.replace(" ", ", ")), (5, y), (9, y), (5, u), (2, v), (11, u), (11, u), (12, v), (13, word("c", 50)), (14, ""), (None, x), (14, "!"), (15, v), (15, word("d", 60)), (16, word("d", 60)), (20, word("e", 90)), (21, word("e", 90, (50,)))]


def test_pairs_of_ids_with_several_texts(spark):
    docs = table(spark, near_texts())
    signed = [(r.doc_id, r.sig) for r in minhash_dedup.sign(docs.where("doc_id IS NOT NULL").select("doc_id", "text")).collect()]
    pairs = minhash_dedup.near_pairs(docs)
    assert pairs.where("doc_a >= doc_b").count() == 0
    assert {(r.doc_a, r.doc_b): r.matches for r in minhash_dedup.expand_pairs(pairs).collect()} == brute_pairs(signed, minhash_dedup.MIN_MATCHES)


def test_classes_whose_hashes_are_equal_are_compared(spark, monkeypatch):
    monkeypatch.setattr(minhash_dedup.F, "xxhash64", lambda *_: F.lit(7).cast("long"))
    docs = table(spark, near_texts())
    signed = [(r.doc_id, r.sig) for r in minhash_dedup.sign(docs.where("doc_id IS NOT NULL").select("doc_id", "text")).collect()]
    got = {(r.doc_a, r.doc_b): r.matches for r in minhash_dedup.expand_pairs(minhash_dedup.near_pairs(docs)).collect()}
    assert got == brute_pairs(signed, minhash_dedup.MIN_MATCHES)


def test_classes_and_links_equal_brute_force(spark, corpus, tmp_path):
    for docs in (table(spark, near_texts()), table(spark, ODD), corpus, table(spark, [])):
        ids = {r.doc_id for r in docs.select("doc_id").collect()} - {None}
        pairs = brute_pairs([(r.doc_id, r.sig) for r in minhash_dedup.sign(docs.where("doc_id IS NOT NULL AND text IS NOT NULL").select("doc_id", "text")).collect()], minhash_dedup.MIN_MATCHES)
        group = {i: i for i in ids}
        for _ in ids:
            low = [min(group[a], group[b]) for a, b in pairs]
            if all(group[a] == group[b] for a, b in pairs):
                break
            for (a, b), g in zip(pairs, low, strict=True):
                group[a], group[b] = min(group[a], g), min(group[b], g)
        rows = minhash_dedup.near_classes(docs).collect()
        assert len(rows) == len(ids) and {r.doc_id: (r.class_id, r.links) for r in rows} == {i: (group[i], sum(i in p for p in pairs)) for i in ids}
    corpus.write.parquet(str(tmp_path / "documents.parquet"))
    assert queries.op6_minhash_pairs(spark, str(tmp_path)).count() == corpus.count()


def test_signature_estimates_resemblance():
    a, b = ["w%d x y%d" % (i, i) for i in range(400)], ["w%d x y%d" % (i, i) for i in range(100, 500)]
    data, offsets = text_buffers(pa.array([" ".join(a), " ".join(b)]))
    s = minhash_dedup.signatures(data, offsets, 512, 3)
    assert abs((s[0] == s[1]).mean() - 0.6) < 0.08


def test_groups_and_odd(spark):
    pairs = spark.createDataFrame([(1, 2, 64), (2, 3, 40), (5, 9, 33), (9, 7, 50), *((100 + i, 101 + i, 60) for i in range(40))], "doc_a long, doc_b long, matches int")
    got = {r.doc_id: r.group_id for r in minhash_dedup.groups(pairs).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 5: 5, 9: 5, 7: 5, **{100 + i: 100 for i in range(41)}}
    assert minhash_dedup.groups(pairs.where("doc_a < 0")).count() == 0
    odd = table(spark, ODD)
    assert [(r.doc_a, r.doc_b, r.matches) for r in minhash_dedup.near_pairs(odd).collect()] == [(4, 5, 64)]
    kept = minhash_dedup.drop_near_duplicates(odd)
    assert kept.columns == odd.columns and sorted((r.doc_id or 0) for r in kept.collect()) == [0, 1, 2, 3, 4, 6, 7]
    assert minhash_dedup.near_pairs(table(spark, [])).count() == 0


def test_rows_with_one_id_keep_their_own_groups(spark):
    copy, other = " ".join(f"w{i}" for i in range(80)), " ".join(f"u{i}" for i in range(80))
    made = [(1, copy), (2, copy + " more"), (2, other), (3, "quite another text of few words"), (4, other + " more"), (4, other)]
    kept = minhash_dedup.drop_near_duplicates(table(spark, made)).collect()
    assert sorted((r.doc_id, r.text) for r in kept) == sorted([made[0], made[2], made[3]])


def test_a_column_called_like_a_key_stays(spark):
    text = " ".join(f"w{i}" for i in range(60))
    docs = spark.createDataFrame([(1, text, "a", 5, None), (2, text, "b", 6, "k")], "doc_id long, text string, _row_key string, _id int, _hash string")
    kept = minhash_dedup.drop_near_duplicates(docs)
    assert kept.dtypes == docs.dtypes and [tuple(r) for r in kept.collect()] == [(1, text, "a", 5, None)]


# ---------------------------------------------------------------- 8 repeated passages


def brute_passages(rows, least):
    found, where = {}, {}
    for key in {r for r in rows if r[1] is not None}:
        found[key] = re.findall(r"[A-Za-z0-9\u0080-\U0010ffff]+", key[1].lower())
        for i in range(len(found[key]) - least + 1):
            where.setdefault(tuple(found[key][i : i + least]), set()).add(key)
    out = []
    for key, w in found.items():
        spans = []
        for i in range(len(w) - least + 1):
            if len(where[tuple(w[i : i + least])]) > 1:
                if spans and i <= spans[-1][1]:
                    spans[-1][1] = i + least
                else:
                    spans.append([i, i + least])
        out += [(key[0], a, b) for a, b in spans]
    return sorted(out, key=str)


def test_suffix_array_and_prefixes():
    r = np.random.default_rng(0)
    for _ in range(200):
        _, s = np.unique(np.append(r.integers(1, int(r.integers(2, 6)), size=int(r.integers(1, 60))), 0), return_inverse=True)
        sa = suffix_dedup.suffix_array(s)
        assert sa.tolist() == sorted(range(len(s)), key=lambda i, s=s: s[i:].tolist())
        lcp = suffix_dedup.common_prefixes(s, sa)
        for i in range(1, len(sa)):
            a, b, k = s[sa[i - 1] :].tolist(), s[sa[i] :].tolist(), 0
            while k < min(len(a), len(b)) and a[k] == b[k]:
                k += 1
            assert k == lcp[i]


@pytest.mark.parametrize("shard_words,hot", [(300, suffix_dedup.HOT), (150_000, 3), (150_000, suffix_dedup.HOT)])
def test_repeated_passages_equal_brute_force(spark, corpus, shard_words, hot):
    rows = [(r.doc_id, r.text) for r in corpus.collect()]
    long = rows[3][1]
    rows += [(9001, "And " * 300), (9002, "before it And " * 1 + "And " * 120 + long[:900]), (9003, long[200:1500] + " x " + rows[7][1][:700])]
    got = sorted(map(tuple, suffix_dedup.repeated_passages(table(spark, rows), shard_words=shard_words, hot=hot).collect()), key=str)
    assert got and got == brute_passages(rows, suffix_dedup.MIN_WORDS)


def test_texts_that_repeat_themselves(spark):
    """A word said 200,000 times by three documents is one context each, not one at each word."""
    rows = [(1, "echo " * 200_000), (2, "x " + "echo " * 200_000), (3, "echo " * 150_000 + "y"), (4, "echo " * 49)]
    got = sorted(map(tuple, suffix_dedup.repeated_passages(table(spark, rows)).collect()))
    assert got == [(1, 0, 200_000), (2, 1, 200_001), (3, 0, 150_000)]
    row, anchor, lo, end = suffix_dedup.merged_contexts(np.array([0, 0, 0, 1]), np.array([5, 5, 5, 5]), np.array([9, 0, 3, 4]), np.array([12, 4, 8, 6]))
    assert list(zip(row, lo, end)) == [(0, 0, 8), (0, 9, 12), (1, 4, 6)]


def test_hot_anchors_with_different_surroundings(spark):
    """A phrase of twenty words that two hundred documents have, each among words of its own, and one copy of it all."""
    phrase = " ".join(f"p{i}" for i in range(20))
    rows = [(k, " ".join(f"a{k}x{i}" for i in range(60)) + f" {phrase} " + " ".join(f"b{k}x{i}" for i in range(60))) for k in range(200)]
    rows.append((999, rows[7][1]))
    for hot in (5, 1_000):
        assert sorted(map(tuple, suffix_dedup.repeated_passages(table(spark, rows), hot=hot).collect())) == [(7, 0, 140), (999, 0, 140)]


def test_repeated_passages_odd(spark):
    text = " ".join(f"w{i}" for i in range(60))
    rows = ODD + [(20, text), (20, text), (None, "x " + text)]
    assert sorted(map(tuple, suffix_dedup.repeated_passages(table(spark, rows)).collect()), key=str) == [(20, 0, 60), (None, 1, 61)]
    assert suffix_dedup.repeated_passages(table(spark, ODD)).count() == 0
    assert suffix_dedup.repeated_passages(table(spark, [])).count() == 0


# ---------------------------------------------------------------- 9 fingerprints


def test_fingerprints_are_locally_consistent(corpus):
    texts = [r.text for r in corpus.where("n_chars > 1500").limit(12).collect()]
    shared = texts[0][:1400]
    made = [shared] + [f"{'z' * k}{t[:317]}{shared}{t[317:600]}" for k, t in enumerate(texts[1:])]
    _, _, sketches = fingerprints.fingerprint_batch(*text_buffers(pa.array(made)), 4)
    own = set(sketches[0].tolist())
    for s in sketches[1:]:
        assert len(own & set(s.tolist())) >= 0.5 * len(own)
    _, _, other = fingerprints.fingerprint_batch(*text_buffers(pa.array(texts[5:7])), 4)
    assert fingerprints.resemblance(sketches[0], other[1]) < 0.1


def test_fingerprint_names_ignore_batch_and_odd(spark):
    texts = ["abcabcabd" * 40, "", "a", "aa", "ab", "x" * 1000, "abcabcabd" * 40]
    levels, root, sk = fingerprints.fingerprint_batch(*text_buffers(pa.array(texts)))
    for i, t in enumerate(texts):
        one = fingerprints.fingerprint_batch(*text_buffers(pa.array([t])))
        assert one[1][0] == root[i] and one[0][0] == levels[i] and one[2][0].tolist() == sk[i].tolist()
    assert root[0] == root[6] and len({int(x) for x in root}) == 6 and root[1] == 0
    got = fingerprints.fingerprints(table(spark, ODD)).collect()
    assert len(got) == len(ODD) and sum(r.root == 0 for r in got) == 2 and fingerprints.fingerprints(table(spark, [])).count() == 0


def test_fingerprints_share_short_passages(spark, corpus):
    """Passages of 51 words in two unrelated texts, and texts of 20 words inside long ones, at production parameters."""
    rng = random.Random(3)
    texts = [r.text for r in corpus.where("n_chars > 1500").orderBy("doc_id").limit(60).collect()]
    made, passages = [], 30
    for _ in range(passages):
        p, a, b = (t.split() for t in rng.sample(texts, 3))
        i, x, y = rng.randrange(len(p) - 51), rng.randrange(len(a)), rng.randrange(len(b))
        made += [" ".join(a), " ".join(b), " ".join(a[:x] + p[i : i + 51] + a[x:]), " ".join(b[:y] + p[i : i + 51] + b[y:]), " ".join(p[i : i + 20]), " ".join(p)]
    got = fingerprints.fingerprints(table(spark, list(enumerate(made)))).orderBy("doc_id").collect()
    named = [{(x.level, x.name) for x in r.phrases} for r in got]
    shared = [bool((named[k + 2] & named[k + 3]) - (named[k] & named[k + 1])) for k in range(0, len(named), 6)]
    assert sum(shared) >= passages - 1
    assert sum(bool(named[k + 4] & named[k + 5]) for k in range(0, len(named), 6)) >= passages - 2
    for r, own in zip(got, named, strict=True):
        assert {x for k, x in own if k == min(r.levels, fingerprints.SKETCH_LEVEL)} == set(r.sketch) and (r.levels, r.root) in own
        assert {k for k, _ in own} == set(range(min(r.levels, fingerprints.LOWEST_LEVEL), r.levels + 1)) and len(r.phrases) == len(own)


def naive_names(text):
    """The parse by its definition, a document and a name at a time: [(level, names)]."""
    M = (1 << 64) - 1

    def mix(x):
        x ^= x >> 30
        x = x * 0xBF58476D1CE4E5B9 & M
        x ^= x >> 27
        x = x * 0x94D049BB133111EB & M
        return x ^ x >> 31

    low = lambda x: (x & -x).bit_length() - 1
    gold = 0x9E3779B97F4A7C15
    names, level, out = [mix(b + 1) for b in text.encode()], 0, []
    while names:
        out.append((level, names))
        if len(names) == 1:
            break
        level += 1
        runs = []
        for n in names:
            if runs and runs[-1][0] == n:
                runs[-1][1] += 1
            else:
                runs.append([n, 1])
        names = [n if k == 1 else mix(n ^ (k * gold & M) ^ level) for n, k in runs]
        label = []
        for i, n in enumerate(names):
            b = low(n ^ (names[i - 1] if i else ~n & M))
            label.append(b << 1 | n >> b & 1)
        for _ in range(fingerprints.ROUNDS - 1):
            fresh = []
            for i, x in enumerate(label):
                b = low(x ^ (label[i - 1] if i else x ^ 1))
                fresh.append(b << 1 | x >> b & 1)
            label = fresh
        cuts = [0] + [i for i in range(1, len(names) - 1) if label[i] < label[i - 1] and label[i] < label[i + 1]]
        phrases = []
        for a, b in zip(cuts, [*cuts[1:], len(names)], strict=True):
            h = (level + 1) * gold & M
            for n in names[a:b]:
                h = (h ^ n) * 0xD6E8FEB86659FD93 & M
                h ^= h >> 32
            phrases.append(mix(h))
        names = phrases
    return out


def test_fingerprints_equal_a_naive_parse(spark, corpus):
    rows = [(r.doc_id, r.text) for r in corpus.where("n_chars < 1500").limit(40).collect()] + [(9000, "aaaaaaaaab" * 30), (9001, "\u00e9" * 77), (9002, "ab"), (9003, "a")]
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    for r in fingerprints.fingerprints(table(spark, rows)).collect():
        levels = naive_names(dict(rows)[r.doc_id])
        top = levels[-1][0]
        assert (r.levels, r.root) == (top, signed(levels[-1][1][0]))
        assert set(r.sketch) == {signed(x) for x in levels[min(top, fingerprints.SKETCH_LEVEL)][1]}
        assert {(x.level, x.name) for x in r.phrases} == {(k, signed(x)) for k, names in levels if k >= min(top, fingerprints.LOWEST_LEVEL) for x in names}


def test_fingerprints_of_a_long_text(spark):
    text = "".join(f"line {i} of many\n" for i in range(300_000))
    got = {r.doc_id: r for r in fingerprints.fingerprints(table(spark, [(1, text), (2, "z" + text), (3, " " * 5_000_000)])).collect()}
    assert got[1].levels > 8 and got[3].levels == 1 and len(set(got[1].sketch) & set(got[2].sketch)) > 0.99 * len(got[1].sketch)


# ---------------------------------------------------------------- 10 HTML


def naive_labels(found, rules):
    """The second pass by looking, for each block, to the left and right anew."""
    first = [html_extract.first_pass(b, rules) for b in found]
    decided = ("good", "bad")

    def look(i, step):
        near = False
        i += step
        while 0 <= i < len(found):
            if first[i] in decided:
                return first[i], near
            near |= first[i] == "near"
            i += step
        return "bad", near

    labels = []
    for i, label in enumerate(first):
        (left, near_left), (right, near_right) = look(i, -1), look(i, 1)
        if label == "near":
            label = "good" if "good" in (left, right) else "bad"
        elif label == "short":
            label = left if left == right else "good" if (near_left if left == "bad" else near_right) else "bad"
        labels.append(label)
    final = list(labels)
    for i, b in enumerate(found):
        if not b.heading or first[i] not in ("short", "near"):
            continue
        away = 0
        for j in range(i + 1, len(found)):
            if labels[j] == "good" and not found[j].heading:
                if away <= rules.heading_reach:
                    final[i] = "good"
                break
            if labels[j] == first[j] == "bad":
                break
            away += len(found[j].text)
    return final


def test_html_equals_naive_passes(spark, sf):
    rules, rng = html_extract.Rules(), random.Random(4)
    pages = {r.page_id: r.html for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    for r in html_extract.extract_pages(spark.read.parquet(f"{sf}/pages.parquet")).collect():
        found = html_extract.blocks(pages[r.page_id])
        kept = [b.text for b, label in zip(found, naive_labels(found, rules), strict=True) if label == "good"]
        assert (r.text, r.n_blocks, r.n_kept) == ("\n".join(kept), len(found), len(kept))
    makers = [lambda: html_extract.Block("short one", 0, rng.random() < 0.3), lambda: html_extract.Block(GOOD.strip(), 0, False), lambda: html_extract.Block("buy cheap things " * 9, 0, False), lambda: html_extract.Block("the cat of my own here " + "noun " * 12, 0, rng.random() < 0.3), lambda: html_extract.Block("menu", 4, False)]
    for _ in range(500):
        found = [rng.choice(makers)() for _ in range(rng.randint(1, 14))]
        assert html_extract.second_pass(found, rules) == naive_labels(found, rules)


def test_html_time_is_linear():
    """Broken markup of a million characters takes seconds; a scan anew from each < would take hours."""
    for bit in ("<svg ", '<a "', "<a \"'", "<script>", "<!--", "<div>", "</p>", "<", '<a b="<" \'', "'<b \"<b "):
        began = time.perf_counter()
        html_extract.extract(bit * (1_000_000 // len(bit)))
        assert time.perf_counter() - began < 30, bit


GOOD = "The main text of the page is here and it has many of the words that a reader would expect to see in a text. " * 3


def test_html_two_passes():
    page = f"""<html><head><title>No</title><style>p {{}}</style></head><body><nav><ul><li><a href='/a'>Home</a><li><a href="/b>">More</a></ul></nav>
    <h1>A heading</h1><p>{GOOD}</p><p>Short one.</p><p>{GOOD}</p><script>var t = "</p>";</script><div>Buy</div><footer>&copy; us</footer><!-- <p>{GOOD}</p> --></body></html>"""
    text, n, kept = html_extract.extract(page)
    assert text.split("\n") == ["A heading", GOOD.strip(), "Short one.", GOOD.strip()] and kept == 4 and n == 8


def test_html_odd(spark):
    rows = [(1, None), (2, ""), (3, "<p"), (4, "plain"), (4, "plain"), (None, f"<p>{GOOD}<p>{GOOD}"), (5, "<script>" * 50 + GOOD), (6, "<a href='" + "x" * 5000)]
    got = html_extract.extract_pages(spark.createDataFrame(rows, "page_id long, html string")).collect()
    assert len(got) == 8 and [r.n_kept for r in got if r.page_id is None] == [2] and [r.text for r in got if r.page_id in (1, 2, 3)] == ["", "", ""]
    assert html_extract.extract_pages(spark.createDataFrame([], "page_id long, html string")).count() == 0
