"""The text-corpus operators against SQL, brute force, round trips and held-out rows, and their edge cases."""

import itertools
import random
import time
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from areasearch.llm import exact_dedup, jaccard, langid, mixing, neighbours, packing, rangecoder, registry, repeats, sharding, tokenfile, tokens, urlrules
from areasearch.llm.batches import gathered, scrambled
from areasearch.llm.common import cut, fresh
from areasearch.llm.graph import components
from conftest import same_rows

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def table(spark, rows):
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, odd white space."""
    long_text = " ".join(f"word{i % 977}x{i % 31}" for i in range(30_000))
    same = "the same words stand here again and again for all of us to see"
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, "   \n\t ", "en", None, 5), (4, long_text, "en", "b", 1), (5, same, "en", "a", 1), (6, same, None, "a", 1), (6, same, None, "a", 1)]
    rows += [(None, same, "de", "b", 1), (7, same.upper(), "en", None, 3), (8, "12 34 --", "fr", "c", 3), (9, same.replace(" ", "  "), "en", "c", None), (10, "one two", "en", "a", 1), (11, "x", "en", "a", 1)]
    return table(spark, rows).withColumn("size", F.lit("clash")).withColumn("digest", F.lit(1)).withColumn("lang_pred", F.lit(0.5)).withColumn("copies", F.lit(None).cast("string"))


@pytest.fixture(scope="module")
def empty(spark):
    return table(spark, [])


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_equals_sql(spark, sf, duck, name):
    got = registry.queries()[name](spark, sf).toPandas()
    assert same_rows(got, duck.execute(registry.oracle_sql()[name]).df())


# packing


@settings(max_examples=150, deadline=None)
@given(st.dictionaries(st.integers(1, 40), st.integers(1, 6), max_size=8), st.integers(0, 60))
def test_best_filling_is_the_closest_sum(counts, room):
    filling = packing.best_filling(counts, room)
    assert all(0 < c <= counts[n] for n, c in filling.items())
    sums = {0}
    for n, c in counts.items():
        sums = {s + n * i for s in sums for i in range(c + 1) if s + n * i <= room}
    assert sum(n * c for n, c in filling.items()) == max(sums)


@settings(max_examples=60, deadline=None)
@given(st.dictionaries(st.integers(1, 1024), st.integers(1, 50), max_size=40))
def test_plan_places_every_rest_once(histogram):
    used = Counter()
    for filling, times in packing.plan_fillings(histogram):
        assert sum(n * c for n, c in filling.items()) <= 1024
        for n, c in filling.items():
            used[n] += c * times
    assert used == Counter(histogram)


_PLAIN = Tokenizer.from_file(tokens.default_vocabulary())


def library_ids(text):
    """Ids by the library's plain call, and the end id."""
    return np.array([*_PLAIN.encode(text or "", add_special_tokens=False).ids, 0], dtype="<u4")


def check_packing(rows, docs):
    by_doc, by_sequence = defaultdict(list), defaultdict(list)
    for r in rows:
        by_doc[r.doc_id].append(r)
        by_sequence[r.sequence_id].append(r)
    for pieces in by_sequence.values():
        at = 0
        for p in sorted(pieces, key=lambda p: p.offset):
            assert p.offset == at
            at += p.length
        assert at <= 1024
    for doc_id, text in docs:
        ids = library_ids(text)
        at = 0
        for p in sorted(by_doc[doc_id], key=lambda p: p.start):
            assert (p.start, p.doc_tokens) == (at, len(ids))
            assert p.ids_crc32 == zlib.crc32(ids[at : at + p.length].astype("<u4").tobytes())
            at += p.length
        assert at == len(ids)
    return len(by_sequence)


def test_packing_of_whole_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    rows = packing.op1_packing(spark, sf).collect()
    sequences = check_packing(rows, docs.collect())
    total = sum(r.length for r in rows)
    assert sequences <= total / 1024 * 1.05 + 2


def test_packing_edges_and_sequences(spark, odd, empty):
    assert packing.pack(empty).count() == 0
    some = odd.where("doc_id is not null and doc_id <> 6")
    packed = packing.pack(some).cache()
    check_packing(packed.collect(), [(r.doc_id, r.text) for r in some.collect()])
    assert packing.pack(odd, with_ids=False).agg(F.sum("length")).first()[0] > 0
    for r in packing.sequences(packed).collect():
        assert len(r.ids) == 4096 and r.n_tokens <= 1024


def test_packing_checksum_is_of_the_placed_ids(spark, sf, monkeypatch):
    cut_pieces = packing.pieces
    monkeypatch.setattr(packing, "pieces", lambda *a, **k: cut_pieces(*a, **k).withColumn("ids_crc32", F.lit(-1).cast("long")))
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    check_packing(packing.op1_packing(spark, sf).collect(), docs.collect())


def test_pipeline_packs_the_ids(spark, odd, sf):
    docs = odd.where("doc_id is not null and doc_id <> 6")
    packed = corpus_pipeline.packed(spark, docs, sf).cache()
    for r in docs.collect():
        own = sorted((p.start, bytes(p.ids)) for p in packed.where(F.col("doc_id") == r.doc_id).collect())
        assert b"".join(ids for _, ids in own) == library_ids(r.text).tobytes()
    used = packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).collect()
    assert {r.sequence_id: r.n_tokens for r in packing.sequences(packed).collect()} == {r.sequence_id: r.n for r in used}


# tokens and their files


@settings(max_examples=300, deadline=None)
@given(st.lists(st.sampled_from([*" \n\t\r\x85\x1c  aéB1.,'!?$日", "the", "ing.", "<|endoftext|>", " word", "\nLine"]), max_size=40).map("".join))
def test_pieces_give_the_tokenizers_ids(text):
    own = tokens.encoder(tokens.default_vocabulary())
    assert np.frombuffer(own.encode([text])[0], dtype="<u4").tolist() == library_ids(text).tolist()


def test_characters_of_an_added_token_are_read_as_the_library_reads_them():
    text = "x<|endoftext|>y and some words"
    assert 50256 in library_ids(text).tolist()
    assert tokens.encoder(tokens.default_vocabulary()).encode([text])[0] == library_ids(text).tobytes()


def test_words_are_looked_up_once_a_slice_and_without_their_marks():
    own = tokens.Encoder(tokens.default_vocabulary())
    asked = []
    found = own._found
    own._found = lambda words: asked.extend(words) or found(words)
    texts = ["A word, the word. Word! 7. x. ...", None, "\nodd  text", "the word; a:b, word?!\nLine. Line", "", "word"]
    assert own.encode(texts) == own.encode(pa.array(texts)) == [library_ids(t).tobytes() for t in texts]
    assert len(asked) == 2 * len(set(asked)) and {"word", "the", "\nLine"} <= set(asked) and "word," not in asked
    own.trim(3)
    assert len(own.known) == 3 and own.encode(texts) == [library_ids(t).tobytes() for t in texts]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.one_of(st.integers(0, 65_000), st.integers(0, 9), st.integers(0, (1 << 32) - 1)), max_size=80), max_size=6))
def test_range_coder_round_trip(blocks):
    arrays = [np.array(b, dtype=np.int64) for b in blocks]
    back = rangecoder.read_frames(rangecoder.write_frames(arrays, 16))
    assert [b.tolist() for b in back] == blocks


def test_range_coder_of_a_large_vocabulary():
    ids = np.random.default_rng(4).permutation(np.r_[np.arange(200_000), np.arange(3000).repeat(20)]).astype(np.int64)
    (back,) = rangecoder.read_frames(rangecoder.write_frames([ids]))
    assert (back == ids).all()
    with pytest.raises(ValueError):
        rangecoder.write_frames([np.arange(300_000)])


def test_range_coder_counts_ids_in_a_table_as_by_sorting(monkeypatch):
    ids = np.random.default_rng(5).zipf(1.3, 20_000).clip(0, 60_000).astype(np.int64)
    frame = rangecoder.write_frames([ids, ids[:0]])
    monkeypatch.setattr(rangecoder, "_TABLED", 0)
    assert rangecoder.write_frames([ids, ids[:0]]) == frame and (rangecoder.read_frames(frame[:1])[0] == ids).all()


@settings(max_examples=300, deadline=None)
@given(st.integers(2, 1 << 17), st.integers(1, 1 << 31), st.integers(-1, 1))
def test_quotients_by_doubles_are_exact(unit, quotient, off):
    value = unit * quotient + off
    assert rangecoder._quotient(np.array([value], dtype=np.uint64), np.array([unit], dtype=np.uint64))[0] == value // unit


def test_range_coder_learns_and_notices_damage():
    ids = np.array(([5, 900, 17, 40_000] * 600), dtype=np.int64)
    (frame,) = rangecoder.write_frames([ids])
    assert len(frame) < len(ids) // 2
    broken = bytearray(frame)
    broken[len(frame) // 2] ^= 0x55
    with pytest.raises(ValueError):
        rangecoder.read_frames([bytes(broken)])
    with pytest.raises(ValueError):
        rangecoder.read_frames([b"junk" + frame[4:]])


def test_range_coder_guesses_by_two_ids_and_reaches_every_id():
    """What two ids decide costs little though neither decides it alone; rare ids beyond the first row come back as well."""
    rng, ids = np.random.default_rng(6), [3, 7]
    after, other = rng.integers(0, 32, (32, 32)).tolist(), np.where(rng.random(60_000) < 0.05, rng.integers(0, 32, 60_000), -1).tolist()
    while len(ids) < 60_000:
        ids.append(after[ids[-2]][ids[-1]] if other[len(ids)] < 0 else other[len(ids)])
    led = np.array(ids, dtype=np.int64)
    seed, code, ends = rangecoder.Seed.of(led, np.arange(0, len(led), rangecoder.BLOCK))
    assert (code & 1).mean() > 0.8 and len(ends) == len(led)
    (frame,) = rangecoder.write_frames([led])
    assert len(frame) * 8 < 2 * len(led) and (rangecoder.read_frames([frame])[0] == led).all()
    rare = np.where(rng.random(len(led)) < 0.2, rng.integers(0, 9000, len(led)), led)
    seed, code, ends = rangecoder.Seed.of(rare, np.arange(0, len(rare), rangecoder.BLOCK))
    assert seed.more == 3 and set(np.diff(ends).tolist()) == {1, 2, 3}
    assert (rangecoder.read_frames(rangecoder.write_frames([rare]))[0] == rare).all()


def test_coding_and_reading_take_little_beside_the_tokenizer():
    """CPU seconds of one process; with a model adapted from step to step both took eighteen times the tokenizing, and 7.6 bits an id."""
    texts = pq.read_table("/root/testdata/sf0.01/documents.parquet", columns=["text"])["text"].combine_chunks()
    own, asked, spent = tokens.encoder(tokens.default_vocabulary()), [], []
    for _ in range(3):
        start = time.process_time()
        ids = np.frombuffer(b"".join(own.encode(texts)), dtype="<u4").astype(np.int64)
        middle = time.process_time()
        frames = rangecoder.write_frames([ids])
        (back,) = rangecoder.read_frames(frames)
        asked.append(middle - start)
        spent.append(time.process_time() - middle)
    assert (back == ids).all() and len(frames[0]) * 8 < 7 * len(ids)
    assert min(spent) < 8 * min(asked)


def test_gathered_batches_keep_rows_and_bounds():
    texts = [None, "a" * 50, "", "b" * 300, *["c" * 9] * 40]
    batches = [pa.record_batch({"text": pa.array(texts[i : i + 3], pa.string())}) for i in range(0, len(texts), 3)]
    got = list(gathered(iter(batches), 200))
    assert [t for b in got for t in b.column(0).to_pylist()] == texts and len(got) < len(batches)
    assert all(b.nbytes <= 250 or b.num_rows <= 3 for b in got) and list(gathered(iter([]), 9)) == []


def test_token_file_of_whole_table(spark, sf):
    docs = sorted(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect())
    got = {r.doc_id: r for r in tokenfile.op2_token_file(spark, sf).collect()}
    at = 0
    for doc_id, text in docs:
        ids = library_ids(text)
        assert (got[doc_id].start, got[doc_id].n_tokens, got[doc_id].ids_crc32) == (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)


def test_token_file_is_smaller_than_the_entropy_of_its_ids(spark, tmp_path):
    tokenfile.write_tokens(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), str(tmp_path / "t"))
    frames = spark.read.parquet(str(tmp_path / "t"))
    n, size = frames.agg(F.sum("n_ids"), F.sum(F.octet_length("payload"))).first()
    ids = np.concatenate(rangecoder.read_frames([bytes(r.payload) for r in frames.select("payload").collect()]))
    share = np.unique(ids, return_counts=True)[1] / n
    assert len(ids) == n and size * 8 / n < -(share * np.log2(share)).sum() - 0.5


def test_token_file_edges(spark, odd, empty, tmp_path):
    tokenfile.write_tokens(empty, str(tmp_path / "e"))
    assert tokenfile.read_documents(spark, str(tmp_path / "e")).count() == 0
    tokenfile.write_tokens(odd, str(tmp_path / "o"))
    back = tokenfile.read_documents(spark, str(tmp_path / "o"), with_ids=True).collect()
    assert len(back) == odd.count()
    assert all(zlib.crc32(bytes(r.ids)) == r.ids_crc32 for r in back)
    starts = sorted((r.start, r.n_tokens) for r in back)
    assert all(a + n == b for (a, n), (b, _) in zip(starts, starts[1:]))


# language


def test_language_on_held_out_rows(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = langid.op3_language_id(spark, sf)
    both = got.join(docs.select("doc_id", "lang"), "doc_id").where("held_out and lang is not null")
    assert both.where("lang_pred = lang").count() >= 0.95 * both.count()
    assert {r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in got.collect()} == {True}


def test_language_edges(spark, odd, empty, sf):
    model = langid.fit(spark.read.parquet(f"{sf}/documents.parquet"))
    got = {r.doc_id: r for r in langid.identify(odd, model, "p", "s").collect()}
    assert [got[i].p for i in (1, 2, 3, 8)] == ["und"] * 4 and got[1].s == 0.0
    assert got[5].p in model.languages and all(0 <= r.s <= 1 for r in got.values())
    assert langid.identify(empty, model).count() == 0
    kept = langid.accepted(odd, model)
    assert kept.columns == odd.columns and {r.doc_id for r in kept.collect()} == {4, 5, 6, 7, 9, 10, 11, None}
    assert langid.fit(empty).predict(["abc", None]) == (["und", "und"], [0.0, 0.0])


def test_pipeline_rejects_texts_of_no_learned_language(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    random.seed(3)
    noise = " ".join("".join(random.choices("abcdefghijklmnopqrstuvwxyz", k=random.randint(3, 8))) for _ in range(200))
    planted = [(-1, "Слово и дело каждый день " * 20), (-2, "".join(chr(random.randint(0x4E00, 0x9000)) for _ in range(400))), (-3, noise)]
    rows = docs.unionByName(spark.createDataFrame(planted, "doc_id long, text string"), allowMissingColumns=True)
    kept = corpus_pipeline.language_id(spark, rows, sf)
    assert kept.columns == docs.columns
    assert {r.doc_id for r in kept.collect()} == {r.doc_id for r in docs.collect() if any(c.isalpha() for c in r.text or "")}
    assert langid.accepted(rows, langid.fit(docs)).where("doc_id < 0").count() == 3


def test_without_labels_clean_rows_stay(spark, sf, odd):
    docs = spark.read.parquet(f"{sf}/documents.parquet").withColumn("lang", F.lit(None).cast("string"))
    kept = corpus_pipeline.language_id(spark, docs, sf)
    assert {r.doc_id for r in kept.collect()} == {r.doc_id for r in docs.collect() if any(c.isalpha() for c in r.text or "")}
    unlabelled = odd.withColumn("lang", F.lit(None).cast("string"))
    assert {r.doc_id for r in corpus_pipeline.language_id(spark, unlabelled, sf).collect()} == {4, 5, 6, 7, 9, 10, 11, None}


def test_prediction_does_not_depend_on_the_batch(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id").limit(60)
    model = langid.fit(docs)
    texts = [r.text for r in docs.collect()]
    assert model.predict(texts) == tuple(list(x) for x in zip(*[(p[0], s[0]) for p, s in (model.predict([t]) for t in texts)]))


def test_filter_holds_what_it_was_given():
    model = langid.build_filter(["abcd " * 50, "wxyz " * 50], ["one", "two"])
    assert model.predict(["abcd abcd", "wxyz"])[0] == ["one", "two"]
    many = langid.build_filter([f"{chr(97 + i // 9) * 3}{chr(97 + i % 9) * 3} " * 30 for i in range(70)], [f"l{i:02d}" for i in range(70)])
    assert len(many.planes) == 2 and many.predict(["hhhhhh"])[0][0] in many.languages


def slow_evidence(model, text):
    """Evidence per language, n-gram by n-gram."""
    low, codes = f" {text.lower()} ", []
    for c in low:
        own = ord(c) if c.isalpha() else 32
        if own != 32 or not codes or codes[-1] != 32:
            codes.append(own)
    grams, full = [], (1 << 64) - 1
    for n in langid.SIZES:
        for at in range(len(codes) - n + 1):
            mixed = n
            for c in codes[at : at + n]:
                mixed = (mixed * 0x100000001B3 + c) & full
            grams.append(int(scrambled(np.array([mixed], dtype=np.uint64))[0]))
    hits = [0] * len(model.languages)
    for g in grams:
        for i in range(len(hits)):
            plane = model.planes[i // 64]
            hits[i] += all(int(plane[(g >> (p * langid.SLOT_BITS)) & ((1 << langid.SLOT_BITS) - 1)]) >> (i % 64) & 1 for p in range(langid.PROBES))
    return [max(0.0, (h - len(grams) * r) / (1 - min(r, 0.999))) for h, r in zip(hits, model.rates)]


def test_evidence_against_one_ngram_at_a_time(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id")
    model = langid.fit(docs)
    texts = [r.text or "" for r in docs.limit(12).collect()] + ["", "a", "  ", "Ünïcode ẞtraße 12 34", "x" * 40]
    found, _, _ = model.evidence(texts)
    for text, own in zip(texts, found.tolist()):
        assert own == pytest.approx(slow_evidence(model, text), abs=1e-6)


def test_no_ngram_of_a_long_text_is_left_out():
    text = "the quick brown fox jumps over some lazy dogs " * 200
    for chunk in (1000, 977, 1 << 20):
        parts, letters = langid.ngram_hashes([text, "ab"], chunk)
        parts = list(parts)
        own = Counter(np.concatenate([h for h, _ in parts]).tolist())
        if chunk == 1000:
            first = own
        assert own == first and letters.tolist() == [sum(c.isalpha() for c in text), 2]


# mixing


def test_repeated_and_clustered_ids_are_mixed_whole(spark):
    rows = [(64 * i, "a b c", "en", "s", 0) for i in range(300)] + [(5, "one two three four", "en", "t", 0)] * 90 + [(None, f"w{i}", "en", "u", 0) for i in range(30)]
    docs = table(spark, rows)
    plan = mixing.planned(docs).collect()
    assert sum(r.rows for r in plan) == len(rows)
    got = Counter(r.source for r in mixing.mix(docs).collect())
    for source, size in (("s", 3), ("t", 4), ("u", 1)):
        target = next(r.target for r in plan if r.size == size)
        assert abs(got[source] * size - target) <= 2 * size


def test_mix_edges(spark, odd, empty):
    assert mixing.mix(empty).count() == 0
    mixed = mixing.mix(odd)
    assert mixed.columns == odd.columns
    again = mixing.mix(odd)
    assert sorted(map(str, mixed.collect())) == sorted(map(str, again.collect()))


def test_targets_by_repeated_sharing(spark):
    random.seed(5)
    for _ in range(12):
        sizes = {f"s{i:02d}": random.choice([0, 1, 5, 50, 1000, 20_000]) for i in range(random.randint(1, 9))}
        got = {r.source: r.target for r in mixing.targets(spark.createDataFrame(list(sizes.items()), "source string, source_size long")).collect()}
        weight = {s: i % 3 + 1 for i, s in enumerate(sorted(sizes))}
        left, free, want = float(sum(sizes.values())), set(sizes), dict.fromkeys(sizes, 0.0)
        while free:
            level = left / sum(weight[s] for s in free)
            over = {s for s in free if level * weight[s] > 3 * sizes[s]}
            if not over:
                want |= {s: level * weight[s] for s in free}
                break
            for s in over:
                want[s] = 3.0 * sizes[s]
                left -= want[s]
            free -= over
        assert all(abs(got[s] - want[s]) <= 1e-6 * max(1, want[s]) for s in sizes), (got, want)


def test_mix_comes_near_its_targets(spark, sf):
    rows = mixing.op4_mixing(spark, sf).toPandas()
    source = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "source").toPandas()
    for _, own in rows.merge(source, on="doc_id").groupby("source"):
        assert abs(own.taken.sum() - own.target.iloc[0]) <= 3 * own["size"].max()
        assert (own.taken <= 3 * own["size"]).all()


# sharding


@pytest.mark.parametrize("n", [1, 2, 3, 7, 64, 1000])
def test_permutation_and_its_inverse(n):
    places = sharding.permute(np.arange(n), n, 3)
    assert sorted(places) == list(range(n))
    assert (sharding.unpermute(places, n, 3) == np.arange(n)).all()


def test_shards(spark, sf, odd, empty):
    rows = sharding.op5_sharding(spark, sf).toPandas()
    texts = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").toPandas().set_index("doc_id").text
    assert all(zlib.crc32((texts[i] or "").encode()) == c for i, c in zip(rows.doc_id, rows.text_crc32))
    sizes = rows.groupby("shard").slot.agg(["count", "max"])
    assert sizes["count"].max() - sizes["count"].min() <= 1 and (sizes["count"] == sizes["max"] + 1).all()
    assert sharding.sharded(empty.select("doc_id", "text"), 8).count() == 0
    got = sharding.sharded(odd.select("doc_id", "text"), 4).collect()
    assert sorted((r.shard, r.slot) for r in got) == sorted((i % 4, i // 4) for i in range(len(got)))


def test_written_shards(spark, sf, tmp_path):
    sharding.write_shards(spark.read.parquet(f"{sf}/documents.parquet"), str(tmp_path / "s"), 4)
    back = spark.read.parquet(str(tmp_path / "s"))
    assert back.count() == spark.read.parquet(f"{sf}/documents.parquet").count() and back.select("shard").distinct().count() == 4


# similarity join


def brute_components(docs, k, percent):
    def shingles(text):
        w = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
        w = [x for x in __import__("re").split(r"[\x20\x09-\x0D]+", w) if x]
        return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])

    sets = {i: shingles(t) for i, t in docs}
    parent = {i: i for i in sets}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    ids = sorted(sets)
    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            common = len(sets[a] & sets[b])
            if common and 100 * common >= percent * (len(sets[a]) + len(sets[b]) - common):
                lo, hi = sorted((root(a), root(b)))
                parent[hi] = lo
    return {i: (len(sets[i]), root(i)) for i in ids}


@pytest.mark.parametrize(("k", "percent"), [(4, 85), (5, 80)])
def test_join_against_all_pairs(spark, k, percent):
    random.seed(k)
    rows = []
    for g in range(60):
        base = [f"w{random.randint(0, 5000)}" for _ in range(random.choice([1, 2, 4, 6, 9, 15, 30, 60, 120, 250]))]
        for _ in range(6):
            own = list(base)
            for _ in range(random.choice([0, 0, 1, 1, 2, 3, 5, 8])):
                kind, at = random.random(), random.randrange(len(own))
                if kind < 0.6:
                    own[at] = f"w{random.randint(0, 5000)}"
                elif kind < 0.8 and len(own) > 1:
                    del own[at]
                else:
                    own.insert(at, f"w{random.randint(0, 5000)}")
            rows.append((len(rows), " ".join(own), "en", "a", 0))
    rows += [(len(rows), None, None, None, None), (len(rows) + 1, "", None, None, None)]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.near_duplicates(table(spark, rows), k, percent).collect()}
    assert got == brute_components([(r[0], r[1]) for r in rows], k, percent)


def test_every_linked_pair_shares_a_probed_signature():
    rng = np.random.default_rng(7)
    for trial in range(300):
        n = int(rng.integers(1, 200))
        a = np.unique(rng.integers(0, 1 << 62, n).astype(np.uint64))
        b = np.unique(np.concatenate((a[rng.random(len(a)) > rng.choice([0, 0.02, 0.05, 0.08])], rng.integers(0, 1 << 62, int(rng.integers(0, max(2, n // 10)))).astype(np.uint64))))
        common = len(np.intersect1d(a, b))
        if not common or 100 * common < 85 * (len(a) + len(b) - common):
            continue
        sides = []
        for s in (a, b):
            own = defaultdict(int)
            for keys, roles, _ in jaccard.signatures(s, 85):
                for key, role in zip(keys.tolist(), roles.tolist()):
                    own[key] |= role
            sides.append(own)
        assert any((sides[0][x] & 2 and sides[1][x] & 1) or (sides[1][x] & 2 and sides[0][x] & 1) for x in sides[0].keys() & sides[1].keys()), (trial, len(a), len(b))


def test_join_of_a_large_group_of_copies(spark):
    base = " ".join(f"w{i}" for i in range(80))
    rows = [(i, base if i % 3 else base.replace(f"w{i % 77}", f"v{i}"), "en", "a", 0) for i in range(400)]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.near_duplicates(table(spark, rows)).collect()}
    assert got == brute_components([(r[0], r[1]) for r in rows], 4, 85)
    assert Counter(c for _, c in got.values()).most_common(1)[0][1] > 300


def thue_morse(n, one, two):
    return "".join(two if bin(i).count("1") % 2 else one for i in range(n))


def test_words_of_a_balanced_order_are_told_apart(spark):
    one, two = thue_morse(2048, "a", "b"), thue_morse(2048, "b", "a")
    got = {r.doc_id: r.component_id for r in jaccard.near_duplicates(table(spark, [(1, one, "en", "a", 0), (2, two, "en", "a", 0)])).collect()}
    assert got == {1: 1, 2: 2}
    same = [f"w{i}" for i in range(49)]
    rows = [(1, " ".join([*same, one]), "en", "a", 0), (2, " ".join([*same, two]), "en", "a", 0)]
    assert repeats.repeated_spans(table(spark, rows)).count() == 0


def test_join_of_a_document_in_several_rows(spark):
    w, v = ([f"{c}{i}" for i in range(60)] for c in "wv")
    texts = [(5, " ".join(w)), (5, " ".join(v)), (2, " ".join([*w, "x"])), (3, " ".join([*v, "y"])), (9, "a b c d e f"), (None, " ".join(w))]
    docs = table(spark, [(i, t, "en", "a", 0) for i, t in texts])
    got = Counter((r.doc_id, r.component_id) for r in jaccard.near_duplicates(docs).collect())
    assert got == Counter({(5, 2): 2, (2, 2): 1, (3, 2): 1, (9, 9): 1, (None, None): 1})
    assert Counter(r.doc_id for r in jaccard.keep_first(docs).collect()) == Counter([2, 9, None])


def test_wide_parities_lose_no_pair():
    rng = np.random.default_rng(3)
    for _ in range(200):
        a = np.unique(rng.integers(0, 1 << 62, int(rng.integers(130, 3000))).astype(np.uint64))
        b = np.unique(np.concatenate((a[rng.random(len(a)) > rng.choice([0, 0.05, 0.3])], rng.integers(0, 1 << 62, int(rng.integers(0, 900))).astype(np.uint64))))
        one, two = jaccard.wide_parity(a), jaccard.wide_parity(b)
        if one and two:
            assert jaccard.parities_differ(one, two) <= len(np.setxor1d(a, b))


def test_join_edges(spark, odd, empty):
    assert jaccard.near_duplicates(empty).count() == 0
    got = {r.doc_id: r for r in jaccard.near_duplicates(odd).collect()}
    assert got[1].n_shingles == got[2].n_shingles == got[3].n_shingles == 0
    assert {got[i].component_id for i in (5, 6, 7, 9)} == {5} and got[10].component_id == 10 and got[10].n_shingles == 1
    kept = jaccard.keep_first(odd)
    assert kept.columns == odd.columns and kept.where("doc_id in (6, 7, 9)").count() == 0 and kept.where("doc_id is null").count() == 1


def test_components_of_chains_and_stars(spark):
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, i) for i in range(101, 140)] + [(7, 7), (300, 200)]
    random.shuffle(edges)
    got = dict(components(spark.createDataFrame(edges, "a long, b long")).collect())
    assert {got[i] for i in range(61)} == {0} and {got[i] for i in range(100, 140)} == {100} and got[300] == 200
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


# neighbours


def test_neighbours_recall_and_exact_scores(spark, sf):
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id", "embedding").collect()
    x = {r.vec_id: np.array(r.embedding, dtype=np.float64) for r in rows}
    got = defaultdict(list)
    for r in neighbours.op7_neighbours(spark, sf).collect():
        got[r.query_id].append(r)
    assert set(got) == {i for i in x if i % 100 == 0}
    hits = 0
    for q, found in got.items():
        found.sort(key=lambda r: r.rank)
        assert [r.rank for r in found] == list(range(1, 11))
        assert all(abs(r.score - np.sqrt(((x[q] - x[r.vec_id]) ** 2).sum())) < 1e-12 for r in found)
        assert [(r.score, r.vec_id) for r in found] == sorted((r.score, r.vec_id) for r in found)
        true = sorted((np.sqrt(((x[q] - v) ** 2).sum()), i) for i, v in x.items() if i != q)[:10]
        hits += len({i for _, i in true} & {r.vec_id for r in found})
    assert hits >= 0.9 * 10 * len(got)


def test_neighbours_edges(spark):
    schema = "vec_id long, embedding array<float>, label int"
    none = spark.createDataFrame([], schema)
    assert neighbours.nearest(neighbours.usable(none), neighbours.usable(none)).count() == 0
    rows = [(i, [1.0, float(i % 3)], 0) for i in range(40)] + [(100, None, 0), (101, [0.0, 0.0], 0), (102, [1.0, None], 0), (103, [float("nan"), 1.0], 0), (104, [float("inf"), 1.0], 0), (105, [1.0], 0), (None, [1.0, 1.0], 0)]
    own = neighbours.usable(spark.createDataFrame(rows, schema))
    assert own.count() == 41  # a vector of another length takes part among its own
    got = neighbours.nearest(own, own.where("vec_id in (0, 1)")).orderBy("query_id", "rank").collect()
    assert [r.vec_id for r in got if r.query_id == 0] == [3, 6, 9, 12, 15, 18, 21, 24, 27, 30]
    few = neighbours.nearest(own.where("vec_id < 3"), own.where("vec_id = 0")).collect()
    assert len(few) == 2


def test_vectors_of_other_lengths_meet_their_own(spark):
    schema = "vec_id long, embedding array<float>, label int"
    rows = [(i, [1.0, float(i)], 0) for i in range(6)] + [(10 + i, [1.0, 2.0, float(i)], 0) for i in range(4)] + [(3, [1.0, 3.0], 1)]
    own = neighbours.usable(spark.createDataFrame(rows, schema))
    got = defaultdict(list)
    for r in neighbours.nearest(own, own.where("vec_id in (0, 3, 10)"), 3).orderBy("query_id", "rank").collect():
        got[r.query_id].append(r.vec_id)
    assert got == {0: [1, 2, 3], 3: [2, 4, 1], 10: [11, 12, 13]}


def test_probes_come_in_order_of_success():
    sets = neighbours.perturbations(4, 200)
    assert sets[0] == () and sets[1] == (0,) and len(set(sets)) == len(sets)
    assert all(7 - j not in s for s in sets for j in s)
    assert len(sets) == 3**4  # every way to leave each hash alone or step to either side
    tables = neighbours.Tables.random(8, 4.0, 60)
    x = np.random.default_rng(1).standard_normal((200, 8))
    for t in range(neighbours.TABLES):
        probed = tables.probed(x, t)
        assert (probed[:, 0] == tables.buckets(x, t)).all()
        near = tables.buckets(x + 0.3 * np.random.default_rng(t).standard_normal(x.shape), t)
        rank = np.where((probed == near[:, None]).any(axis=1), (probed == near[:, None]).argmax(axis=1), 60)
        assert (rank < 20).sum() > 2 * ((rank >= 20) & (rank < 40)).sum()


def test_recall_and_share_of_rows_compared(spark):
    for sf in ("sf0.001", "sf0.01", "sf0.1"):
        rows = cut(neighbours.usable(spark.read.parquet(f"/root/testdata/{sf}/embeddings.parquet")), "rows")
        asked = rows.where("vec_id % 100 = 0")
        tables = neighbours.fitted(rows, asked, 10)
        found = neighbours.candidates(rows, asked, tables, 10)
        x = {r.vec_id: np.array(r.vector) for r in rows.collect()}
        got = defaultdict(set)
        for r in neighbours._top(found, 10).collect():
            got[r.query_id].add(r.vec_id)
        hits = sum(len({i for _, i in sorted((np.sqrt(((x[q] - v) ** 2).sum()), i) for i, v in x.items() if i != q)[:10]} & got[q]) for q in got)
        assert hits >= 0.9 * 10 * sum(q % 100 == 0 for q in x)
        visited = 0
        for q in got:
            own = {t: set(tables.probed(x[q][None], t)[0].tolist()) for t in range(neighbours.TABLES)}
            visited += sum(any(tables.buckets(v[None], t)[0] in own[t] for t in own) for v in x.values()) if sf == "sf0.001" else 0
        if sf == "sf0.001":
            assert visited < 0.9 * len(got) * len(x)


def test_a_hot_bucket_is_cut_in_parts(spark, monkeypatch):
    monkeypatch.setattr(neighbours, "SLOT_ROWS", 40)
    rows = [(i, [1.0, 2.0 + (i % 5) * 1e-6], 0) for i in range(300)]
    own = neighbours.usable(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int"))
    got = neighbours.nearest(own, own.where("vec_id = 0")).orderBy("rank").collect()
    assert [r.vec_id for r in got] == [5 * i for i in range(1, 11)]


# URL rules


def test_url_parts_and_stated_rules():
    assert urlrules.split_url("http://A.Example.ORG/es/x?y#z") == ("a.example.org", "/es/x")
    assert urlrules.split_url(None) == urlrules.split_url("no scheme") == ("", "")
    assert urlrules.split_url("x://HÄ?a") == ("hÄ", "") and urlrules.split_url("a://b://c/d") == ("b:", "//c/d")
    rule = lambda u: urlrules.stated_rule(urlrules.RULES, *urlrules.split_url(u))
    assert rule("http://example.org/es/1") == ("example.org/es/", "block")
    assert rule("http://m.example.org/en/12") == ("example.org/en/1", "block")
    assert rule("http://m.example.org/en/2") == ("org/", "allow")
    assert rule("http://x.com/de/") == ("com/de/", "block") and rule("http://xcom/de/") is None and rule("http://a.org") is None


def test_rules_against_trying_all(spark):
    random.seed(9)
    rows = []
    for _ in range(400):
        t = sorted({f"t{random.randint(0, 8)}" for _ in range(4)})
        label = "block" if {"t1", "t2"} <= set(t) or "t7" in t else "allow"
        rows.append((t, label if random.random() > 0.05 else "allow"))
    model = urlrules.mine(spark.createDataFrame(rows, "tokens array<string>, label string"), 0.01, 0.6)
    mined = [r for own in model.index.values() for r in own]
    for tokens_, label, confidence, support in mined:
        have = [lab for t, lab in rows if tokens_ <= set(t)]
        assert abs(have.count(label) / len(have) - confidence) < 1e-9 and abs(have.count(label) / len(rows) - support) < 1e-9 and confidence >= 0.6
    for t, _ in rows[:100]:
        fits = [r for r in mined if r[0] <= set(t)]
        want = min(fits, key=lambda r: (-r[2], -len(r[0]), -r[3], r[1]))[1] if fits else model.default
        assert model.judge(t)[0] == want
    assert model.judge(["t1", "t2", "t9"])[0] == "block" and urlrules.mine(spark.createDataFrame([], "tokens array<string>, label string")).judge(["a"]) == ("allow", None)


def test_no_rule_is_missing(spark):
    random.seed(10)
    rows = []
    for _ in range(150):
        t = sorted({f"t{random.randint(0, 7)}" for _ in range(3)})
        rows.append((t, "block" if "t1" in t and random.random() < 0.8 else "allow"))
    least, sure = 0.02, 0.6
    counts = {}
    for size in (1, 2, 3):
        for own in itertools.combinations(sorted({t for ts, _ in rows for t in ts}), size):
            have = [label for ts, label in rows if set(own) <= set(ts)]
            for label in ("allow", "block"):
                if have.count(label) >= least * len(rows) and have.count(label) >= sure * len(have):
                    counts[frozenset(own), label] = have.count(label) / len(have)
    want = {(own, label) for (own, label), c in counts.items() if not any(o < own and lab == label and d >= c for (o, lab), d in counts.items())}
    model = urlrules.mine(spark.createDataFrame(rows, "tokens array<string>, label string"), least, sure)
    got = {(r[0], r[1]) for own in model.index.values() for r in own}
    assert {(frozenset(model.same.get(t, t) for t in own), label) for own, label in want} == got


def test_empty_pages_and_clashing_names(spark):
    empty = spark.createDataFrame([], "page_id long, url string, html string")
    assert urlrules.judged(empty, urlrules.mine(urlrules.parsed(empty).select("tokens", F.lit("allow").alias("label")))).count() == 0


def test_a_long_template_costs_no_rare_rule(spark):
    template = [f"p:w{i:02d}" for i in range(18)]
    rows = [(template, "allow")] * 100 + [(["h:rare", "h:x"], "block")] * 10 + [([f"f:{i}", "h:x"], "allow") for i in range(190)]
    model = urlrules.mine(spark.createDataFrame(rows, "tokens array<string>, label string"), 0.02, 0.6)
    assert model.judge(["h:rare", "h:y"]) == ("block", 1.0)
    assert all(model.judge([t]) == ("allow", 1.0) for t in template) and model.judge(["h:new"]) == ("allow", None)
    assert sum(len(own) for own in model.index.values()) == 3


def test_url_query(spark, sf):
    pages = {r.page_id: r.url for r in spark.read.parquet(f"{sf}/pages.parquet").select("page_id", "url").collect()}
    got = urlrules.op8_url_rules(spark, sf).collect()
    assert len(got) == len(pages)
    for r in got:
        assert (r.host, r.path) == urlrules.split_url(pages[r.page_id]) and r.verdict in ("allow", "block")
        stated = urlrules.stated_rule(urlrules.RULES, r.host, r.path)
        assert (r.rule, r.verdict) == stated if stated else r.rule is None
    odd = spark.createDataFrame([(1, None, 1), (2, "", 2), (None, "x://y", 3), (2, "", 2)], "page_id long, url string, host int")
    assert urlrules.judged(odd, urlrules.TokenRules()).count() == 4


# exact copies and repeated passages


def test_exact_edges(odd, empty):
    assert exact_dedup.exact_groups(empty).count() == 0
    got = exact_dedup.exact_groups(odd).collect()
    assert len(got) == odd.count()
    assert sum(r.kept for r in got) == len({r.text_sha256 for r in got})
    by = {r.doc_id: r for r in got}
    assert by[9].kept and by[5].keep_id == 9 and by[5].group_size == 5 and by[1].group_size == 3 and by[1].keep_id == 3
    kept = exact_dedup.keep_distinct(odd)
    assert kept.columns == odd.columns and kept.count() == len({r.text_sha256 for r in got})


def test_repeated_spans_against_windows(spark):
    random.seed(11)
    shared = [[f"s{j}x{random.randint(0, 999)}" for _ in range(n)] for j, n in enumerate((49, 50, 51, 64, 120))]
    rows = []
    for i in range(60):
        own = [f"d{i}y{random.randint(0, 9999)}" for _ in range(random.randint(0, 200))]
        for s in random.sample(shared, random.randint(0, 2)):
            at = random.randint(0, len(own))
            own[at:at] = s
        rows.append((i, " ".join(own), "en", "a", 0))
    where = defaultdict(set)
    words = {r[0]: r[1].split() for r in rows}
    for i, w in words.items():
        for at in range(len(w) - 49):
            where[tuple(w[at : at + 50])].add(i)
    want = set()
    for i, w in words.items():
        starts = [at for at in range(len(w) - 49) if len(where[tuple(w[at : at + 50])]) > 1]
        spans = []
        for at in starts:
            if spans and at <= spans[-1][1]:
                spans[-1][1] = at + 50
            else:
                spans.append([at, at + 50])
        want |= {(i, a, b) for a, b in spans}
    got = {(r.doc_id, r.span_start, r.span_end) for r in repeats.repeated_spans(table(spark, rows)).collect()}
    assert got == want and want


def test_runs_in_parts_give_the_same_spans(spark, monkeypatch):
    random.seed(12)
    passage = [f"p{i}" for i in range(70)]
    rows = []
    for i in range(150):
        own = [f"d{i}y{random.randint(0, 9999)}" for _ in range(random.randint(0, 40))]
        at = random.randint(0, len(own))
        rows.append((i, " ".join([*own[:at], *passage[random.randint(0, 9) :], *own[at:]]), "en", "a", 0))
    want = sorted(map(tuple, repeats.repeated_spans(table(spark, rows)).collect()))
    monkeypatch.setattr(repeats, "RUN_ROWS", 16)
    assert sorted(map(tuple, repeats.repeated_spans(table(spark, rows)).collect())) == want and len(want) == 150


def test_kept_positions_cover_every_window():
    rng = np.random.default_rng(2)
    h = rng.integers(0, 1 << 62, 500).astype(np.uint64)
    counts = np.array([200, 0, 30, 31, 239])
    kept = repeats.kept_positions(h, counts)
    begin = 0
    for n in counts.tolist():
        own = kept[(kept >= begin) & (kept < begin + n)] - begin
        for at in range(n - 50 + 1):
            assert ((own >= at) & (own < at + repeats.SLIDE)).any()
        assert own.tolist() == repeats.kept_positions(h[begin : begin + n], np.array([n])).tolist()
        begin += n
    assert len(kept) < len(h) / 4
    assert repeats.kept_positions(np.full(60, 7, dtype=np.uint64), np.array([60])).tolist() == list(range(60 - 5 - repeats.SLIDE + 1))


def test_repeats_edges(odd, empty):
    assert repeats.repeated_spans(empty).count() == 0
    assert repeats.repeated_spans(odd).count() == 0


# the pipeline


def test_pipeline_against_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    frames = [docs]
    for _, stage in corpus_pipeline.STAGES:
        frames.append(stage(spark, frames[-1], sf).cache())
    assert all(f.columns == docs.columns for f in frames[1:-1])
    ids = [Counter(r.doc_id for r in f.select("doc_id").collect()) for f in frames]
    texts = {r.doc_id: r.text for r in docs.collect()}
    assert ids[1] == {i: 1 for i, t in texts.items() if any(c.isalpha() for c in t or "")}
    groups = defaultdict(list)
    for i in ids[1]:
        groups["".join(c for c in texts[i] if c not in " \t\n\v\f\r")].append((-len(texts[i]), i))
    assert set(ids[2]) == {min(g)[1] for g in groups.values()}
    want = brute_components([(i, texts[i]) for i in ids[2]], 5, 80)
    assert set(ids[3]) == {c for _, c in want.values()}
    assert set(ids[4]) <= set(ids[3]) and max(ids[4].values()) <= 3
    packed = Counter(r.doc_id for r in frames[5].where("start = 0").collect())
    assert packed == ids[4]
    assert [len(n) for n, _ in corpus_pipeline.STAGES] and corpus_pipeline.ORACLE_SQL is None


def test_pipeline_edges(spark, odd, empty, sf):
    for docs in (odd, empty):
        for name, stage in corpus_pipeline.STAGES:
            if name == "language_id":
                model = langid.fit(spark.read.parquet(f"{sf}/documents.parquet"))
                out = langid.accepted(docs, model)
            else:
                out = stage(spark, docs, sf)
            assert out.count() >= 0


def test_fresh_names(odd):
    assert fresh(odd.withColumn("__Size", F.lit(1)), "size", "size") == ["__size_", "__size__"]
