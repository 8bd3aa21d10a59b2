"""The operators against plain versions: hard cases on small fixtures, and the smallest tables whole."""

import math
import random
import struct

import pytest
from brute import backoff, contained, crc, jaccard_groups, quality_counts, repeated_bytes, repeated_words
from pyspark.sql import functions as F

from twigmine.llm import components, kernels, repeats, state, suffixes
from twigmine.llm import op01_jaccard_join as op1
from twigmine.llm import op02_warc as op2
from twigmine.llm import op03_sentencepiece as op3
from twigmine.llm import op04_decontamination as op4
from twigmine.llm import op05_quality_rules as op5
from twigmine.llm import op06_substring_dedup as op6
from twigmine.llm import op07_sharding as op7
from twigmine.llm import op08_lm_scoring as op8
from twigmine.llm import op09_suffix_dedup as op9
from twigmine.llm import op10_language_id as op10
from twigmine.llm import queries

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def prose(rng, n, words=400):
    pool = ["w%d" % i if i % 7 else "é%d" % i for i in range(words)]
    return " ".join(rng.choice(pool) for _ in range(n))


def hard_rows():
    """Nulls, empties, white space, copies, near copies, shared passages, ties, a long text, repeats within a text."""
    rng = random.Random(5)
    base, passage = prose(rng, 300), prose(rng, 60)
    rows = [(1, base), (2, base), (2, base), (3, base.replace("w5", "x5")), (4, None), (5, ""), (6, " \t\n\x0b "), (7, "one two"), (8, "one two"), (None, base), (None, None)]
    rows += [(10 + i, prose(rng, 40) + " " + passage + "\n" + prose(rng, 30)) for i in range(12)]
    rows += [(30, "a" * 5000), (31, "a " * 900), (32, base + " " + base), (33, prose(rng, 20_000)), (34, "ü" * 400), (35, "日本 " * 200), (36, passage), (36, prose(rng, 80)), (-7, passage + " end")]
    near = base.split(" ")
    for i in range(60):
        own = list(near)
        own[rng.randrange(300)] = f"n{i}"
        rows.append((100 + i, " ".join(own)))
    return rows


@pytest.fixture(scope="module")
def rows():
    return hard_rows()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame([(d, t, "en" if (d or 0) % 3 else None, "s%d" % ((d or 0) % 2), len(t or "")) for d, t in rows], DOCS)


@pytest.fixture(scope="module")
def given(spark, small):
    df = spark.read.parquet(f"{small}/documents.parquet")
    return df, [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]


@pytest.fixture
def empty(spark):
    return spark.createDataFrame([], DOCS)


def of(df, *columns):
    return sorted((tuple(r[c] for c in columns) for r in df.collect()), key=repr)


# 1 ----------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("share", [0, state.HOT_SHARE, 1])
def test_jaccard_on_hard_rows(docs, rows, empty, monkeypatch, share):
    """Whether all sets, some or none are frequent enough to meet their rows by broadcast."""
    monkeypatch.setattr(state, "HOT_SHARE", share)
    assert of(op1.similarity_groups(docs), "doc_id", "class_id", "n_links") == jaccard_groups(rows)
    assert op1.similarity_groups(empty).collect() == []


def test_jaccard_splits_large_buckets(docs, rows, monkeypatch):
    monkeypatch.setattr(op1, "BLOCK", 16)
    monkeypatch.setattr(op1, "HOT", 4)
    sets = op1.leaf_buckets
    monkeypatch.setattr(op1, "leaf_buckets", lambda s, r: sets(s, 4, small=8, depth=3))
    assert of(op1.similarity_groups(docs), "doc_id", "class_id", "n_links") == jaccard_groups(rows)


def test_jaccard_on_given_rows(given):
    assert of(op1.similarity_groups(given[0]), "doc_id", "class_id", "n_links") == jaccard_groups(given[1])


def test_jaccard_keeps_one_of_each_group(docs, rows):
    kept = op1.drop_near_copies(docs)
    assert kept.columns == docs.columns
    got = sorted(repr((r.doc_id, r.text)) for r in kept.collect())
    assert len(got) == len(set(got))
    classes = {}
    for d, c, _ in jaccard_groups(rows):
        classes.setdefault(c if c is not None else repr((d, c)), []).append(d)
    ids = [r.doc_id for r in kept.collect()]
    assert all(c in ids for c in classes if isinstance(c, int))
    assert 102 not in ids and 8 not in ids


def test_lower_thresholds_keep_their_links(spark):
    pair = lambda i: [(2 * i + k, " ".join([f"s{i}x{j}" for j in range(40)] + [f"o{i}x{k}x{j}" for j in range(15)])) for k in (0, 1)]
    df = spark.createDataFrame([r for i in range(100) for r in pair(i)], "doc_id bigint, text string")  # each pair: 40 of 70
    got = op1.similarity_groups(df, (1, 2), words=1).collect()
    assert len(got) == 200 and all((r.class_id, r.n_links) == (r.doc_id // 2 * 2, 1) for r in got)


def test_buckets_that_shrink_are_split_on(spark, monkeypatch):
    """Many sets that share half of their shingles: splitting goes on below the usual depth, and loses no link."""
    rng = random.Random(8)
    common = [f"c{i}" for i in range(30)]
    rows = []
    for i in range(120):
        own = [f"o{i}x{j}" for j in range(30)]
        rows += [(2 * i, " ".join(common + own)), (2 * i + 1, " ".join(common + own[:-1] + [f"z{rng.random()}"]))]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    sets = op1.leaf_buckets
    deep = []

    def split(s, r):
        out = sets(s, r, small=8, depth=1)
        deep.append(out.agg(F.max("n")).first()[0])
        return out

    monkeypatch.setattr(op1, "leaf_buckets", split)
    got = op1.similarity_groups(df).collect()
    assert all((r.class_id, r.n_links) == (r.doc_id // 2 * 2, 1) for r in got) and deep[0] < 200


def test_runs_for():
    assert op1.runs_for(0.999) == 2 and op1.runs_for(0.9999999) > 2


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(0, 40)] + [(100, 101), (101, 102), (5, 5)], "a int, b int")
    got = {r.node: r.root for r in components.components(edges).collect()}
    assert got == {**dict.fromkeys(range(41), 0), 100: 100, 101: 100, 102: 100}


# 2 ----------------------------------------------------------------------------------------------------------------


def test_warc(spark, tmp_path, small):
    pages = [(1, "u", "x" * 200), (2, "u", "x" * 200), (3, None, None), (4, "u", ""), (5, "u", "short"), (6, "u", "short"), (7, "a\r\nb", "é" * 60), (8, "q", "é" * 60 + "\r\n\r\nWARC/1.1\r\n"), (None, "n", "y" * 150), (9, "z", "y" * 150), (10, "L", "long " * 100_000)]
    op2.write_archives(spark.createDataFrame(pages, "page_id bigint, url string, html string"), f"file://{tmp_path}/m")
    op2.normalise_archives(spark, f"file://{tmp_path}/m", f"file://{tmp_path}/n", segment_bytes=400)
    got = {r.page_id: r for r in op2.resolved(op2.read_archives(spark, f"file://{tmp_path}/n")).collect()}
    assert len(got) == len(pages) and all(got[i].payload_bytes == len((h or "").encode()) for i, _, h in pages)
    assert [(i, got[i].refers_to) for i in got if got[i].record_type == "revisit"] == [(2, 1)]
    op2.export_archives(spark, f"file://{tmp_path}/n", f"file://{tmp_path}/x")
    import zlib

    for index in (tmp_path / "x").glob("*.idx"):
        data = index.with_name(index.stem + ".warc.gz").read_bytes()
        for line in index.read_text().splitlines():
            name, offset, length = line.split("\t")
            record = zlib.decompress(data[int(offset) : int(offset) + int(length)], 31)
            assert f"WARC-Record-ID: {name}\r\n".encode() in record and record.endswith(b"\r\n\r\n")
    assert of(op2.read_index(spark, f"file://{tmp_path}/n"), "record") == sorted([(f"<urn:page:{'null' if i is None else i}>",) for i, _, _ in pages], key=repr)


@pytest.mark.parametrize("share", [0, state.HOT_SHARE, 1])
def test_warc_of_repeated_rows(spark, tmp_path, monkeypatch, share):
    """Repeated rows of a response give its revisits once, and frequent payloads are met like rare ones."""
    monkeypatch.setattr(state, "HOT_SHARE", share)
    x, y = "x" * 150, "y" * 99
    rows = [(1, "u", x), (1, "u", x), (2, "u", x), (2, "u", x), (None, "u", x), (3, "u", None), (4, "u", y), (5, None, y), (6, "u", x + "é"), (9, "u", x + "é")]
    spark.createDataFrame(rows, "page_id bigint, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    firsts = {}
    for p, _, h in rows:
        if p is not None and len((h or "").encode()) >= op2.MIN_REVISIT:
            firsts[h] = min(p, firsts.get(h, p))
    refers = [firsts.get(h) if p is not None and firsts.get(h, p) != p else None for p, _, h in rows]
    want = [(p, len((h or "").encode()), "revisit" if r else "response", r) for (p, _, h), r in zip(rows, refers, strict=True)]
    assert of(op2.op2_warc(spark, str(tmp_path)), "page_id", "payload_bytes", "record_type", "refers_to") == sorted(want, key=repr)


def test_warc_of_nothing(spark, tmp_path):
    op2.write_archives(spark.createDataFrame([], "page_id bigint, url string, html string"), f"file://{tmp_path}/m")
    op2.normalise_archives(spark, f"file://{tmp_path}/m", f"file://{tmp_path}/n")
    assert op2.read_archives(spark, f"file://{tmp_path}/n").count() == 0


def test_records_arrive_in_any_pieces():
    whole = b"".join(b"WARC/1.1\r\nContent-Length: %d\r\n\r\n%s\r\n\r\n" % (n, b"z" * n) for n in (0, 5, 4000))
    for step in (1, 7, 10_000):
        r = op2.Records()
        got = [len(rec) for a in range(0, len(whole), step) for _, rec in r.feed(whole[a : a + step])]
        assert len(got) == 3 and sum(got) == len(whole) and not r.held


# 3 ----------------------------------------------------------------------------------------------------------------


def test_sentencepiece_parity_and_round_trip(spark, docs, rows, empty):
    import sentencepiece

    model = op3.load_model(spark)
    reference = sentencepiece.SentencePieceProcessor(model_proto=model)
    extra = [(500, "Hello  world \n\tx é 𝄞 <s> <0x0A>"), (501, " lead"), (502, "trail "), (503, "   "), (504, "\x00a"), (505, "mark ▁ here"), (506, "x" * 3000)]
    more = spark.createDataFrame([(d, t, None, None, 0) for d, t in extra], DOCS).withColumn("n_tokens", F.lit("clash"))
    out = op3.encode(docs, model).unionByName(op3.encode(more, model)).collect()
    for r in out:
        if r.text is None:
            assert r.token_ids is None and r.parity is None and r.n_tokens == 0
        else:
            assert r.token_ids == reference.encode(r.text) and r.parity and r.round_trip == ("▁" not in r.text)
            assert r.n_tokens == len(r.token_ids)
    back = op3.decode(op3.encode(docs, model), model).collect()
    assert all(r.decoded == r.text for r in back)
    assert op3.encode(empty, model).count() == 0


def _field(number, kind, payload):
    return op3_varint(number << 3 | kind) + payload


def op3_varint(n):
    out = b""
    while True:
        out += bytes([(n & 127) | (128 if n > 127 else 0)])
        n >>= 7
        if not n:
            return out


def test_unigram_models(spark):
    """A small unigram model, written by hand: pieces, scores, byte fallback, and white space that is dropped."""
    import sentencepiece

    rng = random.Random(3)
    texts = ["▁the", "▁cat", "▁c", "at", "a", "t", "c", "▁", "h", "e", "th", "▁sat", "s", "the", "sat", "é"]
    pieces = [("<unk>", 0.0, 2), ("<s>", 0.0, 3), ("</s>", 0.0, 3)] + [(f"<0x{i:02X}>", 0.0, 6) for i in range(256)] + [(t, -1 - 7 * rng.random(), 1) for t in texts]
    out = b""
    for p, score, kind in pieces:
        body = _field(1, 2, op3_varint(len(p.encode())) + p.encode()) + _field(2, 5, struct.pack("<f", score)) + _field(3, 0, op3_varint(kind))
        out += _field(1, 2, op3_varint(len(body)) + body)
    trainer = _field(3, 0, op3_varint(1)) + _field(35, 0, op3_varint(1)) + _field(4, 0, op3_varint(len(pieces)))
    for drop in (0, 1):
        normaliser = _field(1, 2, op3_varint(8) + b"identity") + _field(3, 0, op3_varint(1)) + _field(4, 0, op3_varint(drop)) + _field(5, 0, op3_varint(1))
        data = out + _field(2, 2, op3_varint(len(trainer)) + trainer) + _field(3, 2, op3_varint(len(normaliser)) + normaliser)
        reference = sentencepiece.SentencePieceProcessor(model_proto=data)
        codec = op3.Codec(data, True)
        assert codec.model.kind == op3.UNIGRAM
        for text in ("the cat sat", "thecat  at", "cat é zoo", " the", "sat ", ""):
            ids, size, _, agrees = codec.encode([text])
            assert ids.tolist() == reference.encode(text), (text, drop)


def test_codec_forgets_in_bounds(spark):
    codec = op3.Codec(op3.load_model(spark), True)
    codec.KEPT = 50
    rng = random.Random(1)
    for _ in range(30):
        text = prose(rng, 60, 500)
        ids, _, back, agrees = codec.encode([text, "same words"])
        assert ids.tolist() == codec.reference.encode(text) + codec.reference.encode("same words") and back.all() and agrees.all()
        assert len(codec.known) <= 50 + 70


@pytest.mark.parametrize("fault", ["drops", "swaps", "joins"])
def test_parity_sees_a_wrong_splitter(spark, fault):
    codec = op3.Codec(op3.load_model(spark), True)
    right = codec._words
    wrong = {"drops": lambda w: w[1:], "swaps": lambda w: w[::-1], "joins": lambda w: ["".join(w)]}[fault]
    codec._words = lambda text: wrong(right(text))
    texts = ["one two three", "four  five \n six", "seven"]
    _, _, back, agrees = codec.encode(texts)
    assert not agrees[:2].any() and not back[:2].any()


def test_parity_sees_a_wrong_normaliser(spark):
    codec = op3.Codec(op3.load_model(spark), True)
    codec.model.__dict__["drop_extra_space"] = True
    _, _, _, agrees = codec.encode(["two  spaces", "one space"])
    assert agrees.tolist() == [False, True]


# 4 ----------------------------------------------------------------------------------------------------------------


def items_of(rows):
    rng = random.Random(9)
    passage = next(t for d, t in rows if d == 36)
    words = passage.split(" ")
    scattered = " ".join(words[:20]) + " " + " ".join(words[40:60])
    return [(1, passage), (1, passage), (2, " ".join(words[:57] + ["zz"] * 3)), (3, prose(rng, 30)), (4, None), (5, ""), (6, "one two"), (7, "w1"), (None, " ".join(words[10:20])), (8, scattered)]


def test_decontamination(spark, docs, rows, empty):
    items = items_of(rows)
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    want = contained(rows, items)
    assert of(op4.contained_items(docs, bench), "doc_id", "item_id", "n_item", "n_shared") == want
    hit = {repr((d, t)) for (d, t) in rows if contained([(d, t)], items)}
    assert sorted(repr((r.doc_id, r.text)) for r in op4.drop_contaminated(docs, bench).collect()) == sorted(repr(x) for x in rows if repr(x) not in hit)
    assert op4.contained_items(empty, bench).count() == 0 and op4.contained_items(docs, bench.limit(0)).count() == 0
    assert op4.drop_contaminated(docs, bench.limit(0)).count() == len(rows)


def test_decontamination_in_blocks(spark, docs, rows, monkeypatch):
    items = items_of(rows)
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    monkeypatch.setattr(op4, "item_blocks", lambda b, f=op4.item_blocks: f(b, 300))
    assert of(op4.contained_items(docs, bench), "doc_id", "item_id", "n_item", "n_shared") == contained(rows, items)


def test_short_items_are_found_inside_long_documents(spark):
    long = " ".join(f"w{i}" for i in range(400))
    docs = spark.createDataFrame([(1, long + " tell me who won " + long), (2, "tell me\n who  won"), (3, "who won tell me"), (4, "won"), (5, None)], "doc_id bigint, text string")
    bench = spark.createDataFrame([(1, "tell me who won"), (2, "won"), (3, "")], "item_id bigint, text string")
    assert of(op4.contained_items(docs, bench), "doc_id", "item_id", "n_item", "n_shared") == [(1, 1, 1, 1), (1, 2, 1, 1), (2, 1, 1, 1), (2, 2, 1, 1), (3, 2, 1, 1), (4, 2, 1, 1)]
    import duckdb

    c = duckdb.connect()
    c.sql("CREATE TABLE documents AS SELECT * FROM (VALUES (1, 'a b c d e f tell me who won g'), (2, 'who won tell me')) x(doc_id, text)")
    c.sql("CREATE TABLE benchmark AS SELECT * FROM (VALUES (1, 'tell me who won'), (2, 'won'), (3, 'b c d e f tell')) x(item_id, text)")
    assert sorted(c.sql(op4.SQL["op4_decontamination"]).fetchall()) == [(1, 1, 1, 1), (1, 2, 1, 1), (1, 3, 2, 2), (2, 2, 1, 1)]


# 5 ----------------------------------------------------------------------------------------------------------------


def test_quality_counts(docs, rows, empty):
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    out = op5.judge(op5.with_counts(docs.withColumn("kept", F.lit("clash"))))
    assert of(out, "doc_id", "text", *names, "base_failed") == sorted(((d, t, *quality_counts(t)) for d, t in rows), key=repr)
    assert all(not r.kept for r in out.collect() if r.base_failed)
    assert op5.filter_quality(empty).count() == 0


def test_quality_thresholds_adapt(spark):
    rng = random.Random(2)
    rows = [(i, prose(rng, 60), "en", "a", 0) for i in range(300)] + [(1000 + i, prose(rng, 60).replace(" ", " # ", 24), "en", "b", 0) for i in range(300)]
    rows += [(5000, prose(rng, 60).replace(" ", " # ", 24), "en", "a", 0), (5001, prose(rng, 60).replace(" ", " ### ", 50), "en", "b", 0)]
    kept = {r.doc_id: r.kept for r in op5.judge(op5.with_counts(spark.createDataFrame(rows, DOCS))).collect()}
    assert not kept[5000] and not kept[5001] and sum(kept[i] for i in range(1000, 1300)) == 300 and all(kept[i] for i in range(300))


def test_sketches_merge(spark):
    x = [random.Random(4).randrange(10**7) for _ in range(500)]
    low = [r[0] for r in spark.createDataFrame([(v,) for v in x], "v bigint").select(op5.bucket(F.col("v"))).collect()]
    assert all(b <= v <= b + max(0, v // 32) for b, v in zip(low, x))


# 6 and 9 ----------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("frequent,size", [(4096, 1 << 21), (3, 1 << 14), (2, 1 << 12)])
def test_repeats_on_hard_rows(docs, rows, monkeypatch, frequent, size):
    monkeypatch.setattr(repeats, "FREQUENT", frequent)
    monkeypatch.setattr(repeats, "HELD_BYTES", 4 * size)
    words = op6.repeated_word_spans(docs, shard_bytes=size)
    assert of(words, "doc_id", "n", "n_removed", "kept_sha256") == repeated_words(rows)
    spans = op9.repeated_byte_spans(docs, shard_bytes=size).withColumn("k", F.size("spans"))
    assert of(spans, "doc_id", "n", "n_removed", "k", "kept_sha256") == repeated_bytes(rows)


def test_repeats_on_given_rows(given):
    df, rows = given
    assert of(op6.repeated_word_spans(df), "doc_id", "n", "n_removed", "kept_sha256") == repeated_words(rows)
    assert of(op9.repeated_byte_spans(df).withColumn("k", F.size("spans")), "doc_id", "n", "n_removed", "k", "kept_sha256") == repeated_bytes(rows)


def test_repeats_keep_columns(docs, rows, empty):
    for remove in (op6.remove_repeated_words, op9.remove_repeated_bytes):
        out = remove(docs.withColumn("n_removed", F.lit("clash")))
        assert out.columns == [*docs.columns, "n_removed"] and out.count() == len(rows)
        assert sum(r.text is None for r in out.collect()) == sum(t is None for _, t in rows)
        assert remove(empty).count() == 0


@pytest.mark.parametrize("seed", range(60))
def test_suffix_arrays(seed):
    import numpy as np

    rng = np.random.default_rng(seed)
    buf = rng.integers(97, 97 + int(rng.integers(1, 5)), int(rng.integers(1, 200))).astype(np.uint8)
    s, depth = bytes(buf), int(rng.integers(1, 60))
    order, _ = suffixes.suffix_order(buf, 10**6)
    assert [s[i:] for i in order] == sorted(s[i:] for i in range(len(s)))
    order, _ = suffixes.suffix_order(buf, depth)
    shared = suffixes.common_prefixes(buf, order, 10**6)
    for i in range(1, len(s)):
        a, b, n = s[order[i - 1] :], s[order[i] :], 0
        while n < min(len(a), len(b)) and a[n] == b[n]:
            n += 1
        assert n == shared[i]


def test_anchors_are_the_smallest_whole_grams():
    """Grams that differ in their lowest bits only are told apart, in shards of any length."""
    import numpy as np

    rng = np.random.default_rng(3)
    for n in (60, 5000, 70_000):
        grams = (rng.integers(0, 40, n).astype(np.uint64) << np.uint64(40)) + rng.integers(0, 4, n).astype(np.uint64)
        _, first, count, at = kernels.anchor_runs(grams, np.array([0]), np.array([n + 7]), 50, 8)
        for f, m, p in list(zip(first.tolist(), count.tolist(), at.tolist()))[:500]:
            for w in (f, f + m - 1):
                assert p == w + int(grams[w : w + 43].argmin())


def test_equal_windows_share_an_anchor():
    import numpy as np

    rng = np.random.default_rng(1)
    a = rng.integers(0, 2**63, 300, dtype=np.uint64)
    b = np.concatenate([rng.integers(0, 2**63, 41, dtype=np.uint64), a[50:200]])
    found = []
    for x in (a, b):
        g = kernels.word_grams(x, 8)
        _, first, n, at = kernels.anchor_runs(g, np.array([0]), np.array([len(x)]), 50, 8)
        found.append({int(f + j): int(g[p]) for f, m, p in zip(first, n, at) for j in range(m)})
    assert len(found[0]) == 251 and all(found[0][50 + i] == found[1][41 + i] for i in range(101))


# 7 ----------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("part_rows", [100_000, 7])
def test_sharding(docs, rows, part_rows, empty):
    text = F.coalesce("text", F.lit(""))
    base = docs.select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.lit("clash").alias("shard"))
    out = op7.uniform_shards(base, ["doc_id", "size", "text_crc32"], part_rows=part_rows)
    got = out.collect()
    assert sorted((repr((r.doc_id, r["size"], r.text_crc32)) for r in got)) == sorted(repr((d, len((t or "").encode()) + 1, crc(t))) for d, t in rows)
    by = {}
    for r in got:
        by.setdefault(r.shard, []).append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    assert max(map(len, by.values())) - min(len(by.get(j, [])) for j in range(16)) <= 1
    again = op7.uniform_shards(base, ["doc_id", "size", "text_crc32"], part_rows=part_rows).collect()
    assert sorted(map(repr, got)) == sorted(map(repr, again))
    assert op7.uniform_shards(empty.select("doc_id"), ["doc_id"]).count() == 0


def test_the_matrix_is_exact_and_hypergeometric():
    rows = [100, 0, 37, 250, 13]
    draws = [op7.draw_matrix(rows, 4, seed) for seed in range(400)]
    for m in draws:
        assert [sum(r) for r in m] == rows and sorted(sum(r[j] for r in m) for j in range(4)) == [100] * 4
    first = [m[0][0] for m in draws]
    mean = sum(first) / len(first)
    spread = sum((x - mean) ** 2 for x in first) / len(first)
    assert abs(mean - 25) < 1 and abs(spread - 100 * 0.25 * 0.75 * 300 / 399) < 4


@pytest.mark.parametrize("good,bad,drawn", [(5, 9, 6), (30, 3, 20), (100, 400, 100), (1, 1, 1), (50, 50, 99), (0, 4, 2), (4, 0, 2)])
def test_hypergeometric_draws_have_the_law(good, bad, drawn):
    import numpy as np

    x = op7.hypergeometric(np.random.default_rng(1), np.full(50_000, good), np.full(50_000, bad), np.full(50_000, drawn))
    seen = np.bincount(x, minlength=drawn + 1) / len(x)
    law = [math.comb(good, i) * math.comb(bad, drawn - i) / math.comb(good + bad, drawn) for i in range(drawn + 1)]
    assert abs(seen - law).max() < 0.01


@pytest.mark.parametrize("total", [2 * 10**9, 5 * 10**10, 10**13])
def test_the_matrix_of_very_many_rows(total):
    import numpy as np

    rows = [total // 64] * 64 + [total - total // 64 * 64]
    m = op7.draw_matrix(rows, 16, 3)
    assert m.sum(axis=1).tolist() == rows and np.ptp(m.sum(axis=0)) <= 1
    part = total / 64
    spread = m[:64].astype(float).var() / (part / 16 * 15 / 16)
    assert abs(m[:64].mean() / (part / 16) - 1) < 1e-3 and 0.8 < spread < 1.2


def test_sharding_splits_a_row_that_fills_a_part(spark):
    rows = spark.range(3000).select(F.when(F.col("id") < 2000, 7).otherwise(F.col("id")).alias("doc_id"), F.lit(1).alias("size"))
    out = op7.uniform_shards(rows, ["doc_id", "size"], shards=4, part_rows=50)
    got = out.groupBy("shard").agg(F.count("*").alias("n"), F.count_distinct("slot").alias("s"), F.sum((F.col("doc_id") == 7).cast("int")).alias("h")).collect()
    assert [r.n for r in got] == [750] * 4 and all(r.n == r.s and 440 < r.h < 560 for r in got)
    assert out.filter("doc_id <> 7").distinct().count() == 1000


# 8 ----------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("order,size", [(1, 1 << 20), (2, 1 << 13), (3, 1 << 13), (4, 1 << 20)])
def test_backoff_scores(docs, rows, order, size, empty):
    plain = [(d, t) for d, t in rows]
    want = sorted(round(x, 6) for d, t in plain for x in backoff([(d, t)], plain, order).values())
    got = op8.backoff_scores(docs, order=order, shard_bytes=size).collect()
    assert len(got) == len(rows) and max(abs(a - b) for a, b in zip(sorted(round(r.log_score, 6) for r in got), want)) < 1e-5
    assert op8.backoff_scores(empty).count() == 0


def test_backoff_scores_of_unseen_texts(spark, docs, rows):
    train = [(d, t) for d, t in rows if d and d % 2]
    asked = [(d, t) for d, t in rows if d and d % 2 == 0 and d > 99]
    want = backoff(asked, train, 3)
    frame = lambda x: spark.createDataFrame(x, "doc_id bigint, text string")
    got = {r.doc_id: r.log_score for r in op8.backoff_scores(frame(asked), frame(train), shard_bytes=1 << 13).collect()}
    assert got.keys() == want.keys() and all(abs(got[d] - want[d]) < 1e-6 for d in want)


@pytest.mark.parametrize("order", [1, 2, 3, 4])
def test_backoff_scores_of_held_out_rows(spark, docs, rows, order):
    want = sorted(round(backoff([r], rows[:i] + rows[i + 1 :], order)[r[0]], 6) for i, r in enumerate(rows))
    got = op8.backoff_scores(docs, order=order, shard_bytes=1 << 13, held_out=True).collect()
    assert len(got) == len(rows) and max(abs(a - b) for a, b in zip(sorted(r.log_score for r in got), want)) < 1e-5
    with pytest.raises(ValueError):
        op8.backoff_scores(docs, docs, held_out=True)


def test_held_out_rows_back_off(spark):
    odd = spark.createDataFrame([(1, "zq xv kw jj qy"), (2, "the cat sat"), (3, "the cat sat")], "doc_id bigint, text string")
    got = {r.doc_id: r.log_score for r in op8.backoff_scores(odd, held_out=True).collect()}
    assert got[1] < got[2] and abs(got[1] - sum(min(i, 2) * math.log(0.4) + math.log(1 / 6) for i in range(5))) < 1e-9
    assert abs(got[2] - math.log(1 / 8)) < 1e-9


@pytest.mark.parametrize("name", ["op8_lm_scoring", "op8_lm_scoring_relational"])
def test_held_out_scores_equal_sql(spark, small, name):
    from oracle import connect, rows_of, rows_of_sql

    got, want = (sorted(x[1]) for x in (rows_of(queries.queries()[name](spark, small)), rows_of_sql(connect(small), op8.SQL[name])))
    assert len(got) == len(want) and all(a[0] == b[0] and a[2] == b[2] and abs(a[1] - b[1]) < 2e-4 for a, b in zip(got, want))


def test_relational_scores_equal_packed_ones(docs, rows, empty):
    want = sorted(round(backoff([r], rows[:i] + rows[i + 1 :], 3)[r[0]], 6) for i, r in enumerate(rows))
    got = op8.relational_scores(docs.withColumn("row", F.lit("clash"))).collect()
    assert len(got) == len(rows) and max(abs(a - b) for a, b in zip(sorted(r.log_score for r in got), want)) < 1e-5
    assert op8.relational_scores(empty).count() == 0


def test_the_backoff_acts_in_the_query(spark, small):
    df = spark.read.parquet(f"{small}/documents.parquet")
    a, b = ({r.doc_id: r.log_score for r in op8.backoff_scores(df, held_out=True, backoff=x).collect()} for x in (0.4, 0.1))
    assert sum(b[d] < a[d] - 1 for d in a) > 0.5 * len(a)
    assert "ln(0.4)" in op8.SQL["op8_lm_scoring"]


@pytest.mark.parametrize("bits", [8, 30, 47, 58, 64])
def test_packing(bits):
    import numpy as np

    rng = np.random.default_rng(bits)
    for n in (0, 1, 2, 7, 500):
        a = np.unique(rng.integers(0, 2**bits, n, dtype=np.uint64)) if n else np.zeros(0, np.uint64)
        width, data = op8.squeeze(a)
        assert (op8.expand(width, data) == a).all()
    counts = rng.integers(0, 600, 50)
    assert (op8.large_counts(op8.small_counts(counts), 50) == counts).all()


# 10 ---------------------------------------------------------------------------------------------------------------


def test_rare_languages_are_modelled(spark):
    said = {"en": "the house stands by the road %d", "de": "das haus steht an der strasse %d", "xx": "qua zzo vvu kky %d", "yy": "oolo ummu illi"}
    many = {"en": 3000, "de": 900, "xx": 4, "yy": 500}
    rows = [(i, said[x] % i if "%" in said[x] else said[x], x) for x, n in many.items() for i in range(n)] + [(0, "alone", "zz"), (1, "unlabelled", None)]
    df = spark.createDataFrame(rows, "id bigint, text string, declared string")
    for key in (None, ["id"]):
        model = op10.fit(df, 80, key)
        assert model.languages == ["de", "en", "xx", "yy"]
        assert model.score(["the road", "die strasse", "vvu zzo", "ummu"])[0].argmax(axis=1).tolist() == [1, 0, 2, 3]
    assert op10.fit(df, 80, ["id"]).languages == op10.fit(df, 10_000).languages
    evidence = df.select("id", "text", "declared", F.lit(None).cast("string").alias("suffix"), F.lit("h").alias("host"), F.col("declared").alias("said"))
    found = op10.identify(evidence, ["id", "said"], op10.fit(evidence, 80, ["id"])).filter("said = 'xx'").collect()
    assert len(found) == 4 and {r.language for r in found} == {"xx"}


def test_rows_for_each_language():
    assert op10.rows_for_each({"a": 5, "b": 7}, 100) == 7
    assert op10.rows_for_each({"a": 4, "b": 900, "c": 3000}, 80) == 38
    assert op10.rows_for_each({}, 80) == 0


def test_language_of_held_out_rows(given):
    df = given[0]
    rows = op10.evidence_of_documents(df)
    model = op10.fit(rows.filter("doc_id % 2 = 0"))
    blind = rows.filter("doc_id % 2 = 1").withColumn("declared", F.lit(None).cast("string")).withColumn("host", F.lit(None).cast("string"))
    got = {r.doc_id: r.language for r in op10.identify(blind, ["doc_id"], model).collect()}
    want = {r.doc_id: r.lang for r in df.select("doc_id", "lang").collect()}
    assert sum(got[d] == want[d] for d in got) >= 0.97 * len(got)


def test_language_evidence_fuses(spark, given):
    model = op10.fit(op10.evidence_of_documents(given[0]))
    text = next(t for d, t in given[1] if given[0].filter(F.col("doc_id") == d).first().lang == "fr")
    ddl = "doc_id bigint, text string, declared string, suffix string, host string"
    base = [(i, text, "fr", "fr", "h") for i in range(40)]
    rows = spark.createDataFrame([*base, (100, "", "de", None, None), (101, None, None, None, "h"), (102, "12 345 !!", "en", "fr", "h"), (103, text, "de", None, None), (104, text, None, None, None)], ddl)
    got = {r.doc_id: r for r in op10.identify(rows, ["doc_id"], model).collect()}
    assert all(got[i].language == "fr" and got[i].accepted for i in (0, 103, 104))
    assert got[101].language == "fr" and not any(got[i].accepted for i in (100, 101, 102))
    # without a text, a declaration weighs against what the corpus and the host say
    assert got[100].posterior < got[101].posterior
    assert got[103].posterior <= got[0].posterior


def plain_posteriors(rows, languages):
    """rows (key, text, declared, suffix, host), all in the sample: language, posterior, text language, by plain counting."""
    from collections import Counter, defaultdict

    def grams(text):
        b = b" " + bytes(c if c > 127 or 97 <= c <= 122 else 32 for c in (text or "").lower().encode()) + b"  "
        return Counter(b[i - 1 : i + 2] for i in range(1, len(b) - 1) if b[i] != 32)

    size = 1 << op10.BITS
    place = lambda g: (int.from_bytes(g, "big") * int(op10.ODD[60]) % 2**64) >> (64 - op10.BITS)
    bags = []
    for _, text, *_ in rows:
        bag = Counter()
        for g, n in grams(text).items():
            bag[place(g)] += n
        bags.append(bag)
    counts = {x: Counter() for x in languages}
    for (_, _, said, _, _), bag in zip(rows, bags):
        if said in counts:
            counts[said].update(bag)
    scores = []
    for (_, _, said, _, _), bag in zip(rows, bags):
        n, score = sum(bag.values()), {}
        for x in languages:
            own = bag if x == said else Counter()
            total = sum(counts[x].values()) - sum(own.values()) + op10.SMOOTH * size
            score[x] = sum(m * math.log((counts[x][g] - own[g] + op10.SMOOTH) / total) for g, m in bag.items()) * min(1, op10.TRIGRAMS / max(n, 1))
        scores.append((n, score, max(languages, key=lambda x: (score[x], -languages.index(x)))))
    seen, under = defaultdict(Counter), defaultdict(Counter)
    for (_, _, _, suffix, host), (n, _, best) in zip(rows, scores):
        if n:
            seen["all"][best] += 1
            under["suffix", suffix][best] += 1
            under["host", host, suffix][best] += 1
    k, whole = len(languages), sum(seen["all"].values())
    corpus = {x: (seen["all"][x] + 1) / (whole + k) for x in languages}
    blend = lambda c, p: {x: (c[x] + op10.KAPPA * p[x]) / (sum(c.values()) + op10.KAPPA) for x in languages}
    out = {}
    for (key, _, said, suffix, host), (n, score, best) in zip(rows, scores):
        prior = corpus
        if suffix is not None and under["suffix", suffix]:
            prior = blend(under["suffix", suffix], corpus)
        if host is not None and under["host", host, suffix]:
            prior = blend(under["host", host, suffix], prior)
        trust = lambda x: 1 if said not in languages else (op10.DECLARED_TRUST if x == said else (1 - op10.DECLARED_TRUST) / max(1, k - 1))  # noqa: B023, E731
        log = {x: score[x] + math.log(prior[x]) + math.log(trust(x)) for x in languages}
        top = max(log.values())
        language = next(x for x in languages if log[x] == top)
        posterior = 1 / sum(math.exp(v - top) for v in log.values())
        out[key] = (language, posterior, best if n else None, bool(n) and posterior >= op10.MIN_POSTERIOR)
    return out


def held_against_plain(rows, languages, got):
    want = plain_posteriors(rows, languages)
    assert got.keys() == want.keys()
    for key, (language, posterior, best, accepted) in want.items():
        r = got[key]
        assert (r.language, r.text_language, r.accepted) == (language, best, accepted) and abs(r.posterior - posterior) < 2e-5, key


def test_language_query_equals_plain_fusion(spark, small, given):
    rows = [tuple(r) for r in op10.evidence_of_documents(given[0]).collect()]
    got = {r.doc_id: r for r in op10.op10_language_id(spark, small).collect()}
    held_against_plain(rows, sorted({r[2] for r in rows if r[2]}), got)


def test_language_of_pages_equals_plain_fusion(spark, small):
    rows = [tuple(r) for r in op10.evidence_of_pages(spark.read.parquet(f"{small}/pages.parquet")).collect()]
    assert len({r[3] for r in rows}) > 1 and len({r[4] for r in rows}) > 1
    got = {r.page_id: r for r in queries.queries()["language_id_of_pages"](spark, small).collect()}
    said = [r[2] for r in rows if r[2]]
    held_against_plain(rows, sorted({x for x in said if said.count(x) >= op10.MIN_ROWS}), got)


@pytest.mark.parametrize("most", [200_000, 0])
def test_language_of_hard_rows_equals_plain_fusion(spark, monkeypatch, most):
    monkeypatch.setattr(op10, "SMALL_ROWS", most)
    rng = random.Random(11)
    words = {"aa": "kala mila tuno sare", "bb": "wox drum hegg zint", "cc": "pli ento mura fesk"}
    rows = []
    for i in range(60):
        x = rng.choice(list(words))
        text = " ".join(rng.choice(words[x].split()) for _ in range(rng.randrange(1, 9)))
        rows.append((i, text, x if rng.random() < 0.7 else None, rng.choice(["s", "t", None]), None))
    rows = [(i, t, d, s, None if s is None else f"h{rng.randrange(3)}.{s}") for i, t, d, s, _ in rows]
    rows += [(100, None, "aa", "s", "h1.s"), (101, "", None, None, None), (102, "12 !", "bb", "t", "h1.t"), (103, "kala " * 3000, "bb", None, None), (104, "kala wox", None, None, None), (105, "x", "unknown", "new", "only.new")]
    ddl = "id bigint, text string, declared string, suffix string, host string"
    got = {r.id: r for r in op10.identify(spark.createDataFrame(rows, ddl), ["id"]).collect()}
    held_against_plain(rows, ["aa", "bb", "cc"], got)


def test_pages_of_nothing_and_nulls(spark):
    ddl = "page_id bigint, url string, html string"
    assert op10.identify(op10.evidence_of_pages(spark.createDataFrame([], ddl)), ["page_id"]).count() == 0
    rows = [(1, None, None), (2, "", ""), (None, "no address", "<html lang=en>"), (3, "http://h.de/x", "<html lang='de'><p>das haus</p>"), (3, "http://h.de/x", "<html lang='de'><p>das haus</p>")]
    got = op10.identify(op10.evidence_of_pages(spark.createDataFrame(rows, ddl)), ["page_id"]).collect()
    assert len(got) == 5 and [r.accepted for r in got if r.page_id in (1, 2)] == [False, False]


def test_language_stage(spark, docs, rows, empty):
    kept = op10.accept_languages(docs)
    assert kept.columns == docs.columns
    ids = [r.doc_id for r in kept.collect()]
    assert 4 not in ids and 5 not in ids and 6 not in ids and ids.count(1) == 1 and ids.count(2) == 2
    assert op10.accept_languages(empty).count() == 0


def test_language_of_pages(spark, small):
    got = queries.queries()["language_id_of_pages"](spark, small).collect()
    assert len(got) == 50 and all(r.accepted for r in got)


# the pipeline and the oracles -------------------------------------------------------------------------------------


def test_pipeline(spark, small):
    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{small}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    classes = {d: c for d, c, _ in jaccard_groups(rows)}
    rows = [(d, t) for d, t in rows if classes[d] == d]
    left = {}
    from brute import repeated_bytes as rb

    report = {d: (n, gone, sha) for d, n, gone, _, sha in rb(rows)}
    out = cp.run(spark, small).collect()
    for name, stage in cp.STAGES[:-1]:
        docs = stage(spark, docs, small)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"], name
    left = {r.doc_id: r.text for r in out}
    assert set(left) <= set(report)
    for d, text in left.items():
        n, gone, _ = report[d]
        assert n - gone - 6 <= len(text.encode()) <= n - gone
        assert not contained([(d, text)], items)
    assert all(r.parity and r.round_trip and r.n_tokens == len(r.token_ids) for r in out)


@pytest.mark.parametrize("name", sorted(x for x in queries.oracle_sql() if not x.startswith("op8")))
def test_equals_sql(spark, small, name):
    from oracle import connect, rows_of, rows_of_sql

    assert rows_of(queries.queries()[name](spark, small)) == rows_of_sql(connect(small), queries.oracle_sql()[name])
