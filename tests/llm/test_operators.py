"""Each operator against brute force, a round trip or held-out labels, and on awkward tables."""

import hashlib
import itertools
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from pagesections.llm import ann, bpe, flac, langid, mixing, packing, quality, reshard, simhash, warc
from pagesections.llm.common import look_up, written

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size int, shard string, slot int, score string, fp string, target string, row string"


def docs_of(spark, texts, sources=None):
    rows = [(i, t, "en", (sources or ["s"] * len(texts))[k], 1, 1, "x", 2, "y", "z", "t", "r") for k, (i, t) in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, ties, repeated rows and clashing column names."""
    texts = [(1, "one two three four"), (2, None), (None, "five six"), (3, ""), (4, "word " * 60_000), (5, "same text here"), (6, "same text here"), (5, "same text here"), (7, " \t\n"), (8, "é日本 x"), (None, None)]
    return docs_of(spark, texts, [None, "b", "a", "a", "b", "a", None, "a", "c", "b", None])


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def ids_of(df):
    return sorted((r["doc_id"] is None, r["doc_id"]) for r in df.select("doc_id").collect())


# -- mixing -----------------------------------------------------------------------------------------------------------


def test_water_fill_reshapes_by_weight():
    got = mixing.water_fill([10, 100, 100], [3, 1, 2], 150)
    assert got[0] == 20 and got[1] == pytest.approx(130 / 3) and got[2] == pytest.approx(260 / 3)
    assert mixing.water_fill([10, 10], [1, 1], 1000) == [20, 20]
    rng = random.Random(1)
    for _ in range(200):
        n = rng.randrange(1, 8)
        sizes, weights = [rng.randrange(0, 50) for _ in range(n)], [rng.choice([1, 2, 3]) for _ in range(n)]
        t = mixing.water_fill(sizes, weights, 1.5 * sum(sizes))
        assert sum(t) == pytest.approx(1.5 * sum(sizes))
        free = {round(x / w, 9) for x, w, s in zip(t, weights, sizes) if x < 2 * s - 1e-9}
        assert len(free) <= 1 and all(x <= 2 * s + 1e-9 for x, s in zip(t, sizes))
        if free:
            assert all(2 * s / w <= next(iter(free)) + 1e-6 for x, w, s in zip(t, weights, sizes) if x >= 2 * s - 1e-9)


def test_mix_meets_targets_and_repeats(spark, sf):
    one = mixing.op1_mixing(spark, sf).toPandas()
    two = mixing.op1_mixing(spark, sf).toPandas()
    key = ["doc_id"]
    assert one.sort_values(key).reset_index(drop=True).equals(two.sort_values(key).reset_index(drop=True))
    text = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    assert all(len((text[d] or "").encode().split()) == s for d, s in zip(one.doc_id, one["size"]))
    assert (one.taken <= 2 * one["size"]).all()
    by = one.groupby("source_size").agg(taken=("taken", "sum"), target=("target", "first"))
    assert (abs(by.taken - by.target) <= 0.02 * by.target + 50).all()


def test_mix_takes_any_number_of_repeated_rows(spark, tmp_path):
    rows = [(1, "a b c d e f g h i j " * 2, "x")] * 1200 + [(i, "w " * 10, "y") for i in range(2, 802)] + [(None, "u v", "z")] * 3000
    spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(5).write.parquet(str(tmp_path / "documents.parquet"))
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    t = mixing.taken(docs).toPandas()
    by = t.groupby("source").agg(taken=("taken", "sum"), target=("target", "first"), size=("size", "max"))
    assert (abs(by.taken - by.target) <= by["size"]).all() and (t.taken <= 2 * t["size"]).all()
    m = mixing.mix(docs).groupBy("source").agg(F.sum(mixing.word_count(F.col("text"))).alias("n")).collect()
    assert {r.source: r.n for r in m} == by.taken.to_dict()


def test_mixing_odd(spark, odd, none):
    assert mixing.taken(none).count() == 0 and mixing.mix(none).count() == 0
    t = mixing.taken(odd)
    assert t.count() == odd.count() and t.where("taken > 2 * size or size is null").count() == 0
    m = mixing.mix(odd)
    assert m.columns == odd.columns
    assert m.select(F.sum(mixing.word_count(F.col("text")))).first()[0] == t.select(F.sum("taken")).first()[0]


# -- byte-level BPE ---------------------------------------------------------------------------------------------------


def test_bpe_like_tiktoken_and_back(spark, sf):
    from pagesections import _tokenizer_assets
    import tiktoken

    t = bpe.bpe()
    e = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=t.ranks, special_tokens={})
    rng = random.Random(2)
    texts = ["", "a", "<|endoftext|>", "a" * 3000, "日本" * 500, " \n\t  x"]
    texts += ["".join(rng.choice("abc  é日\n'll12! ") for _ in range(rng.randrange(80))) for _ in range(300)]
    texts += [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").limit(200).collect()]
    for x in texts:
        ids = t.encode(x)
        assert ids.tolist() == e.encode_ordinary(x)
        assert t.decode_bytes(ids) == x.encode()
    for x in texts[:50]:
        ids, a, b = t.spans(x)
        for i, s, z in zip(ids.tolist(), a.tolist(), b.tolist()):
            assert t.token[i] in x[s:z].encode()
        assert "".join(t.decode_stream([[i] for i in t.encode(x).tolist()])) == x
    assert t.decode_shown([t.tokenizer.id_to_token(int(i)) for i in t.encode("é日 x")]) == "é日 x".encode()


def test_bpe_keeps_no_long_pieces(monkeypatch):
    monkeypatch.setattr(bpe, "KEPT_PIECES", 50)
    t = bpe.ByteBPE(*next(iter(bpe._loaded))) if bpe._loaded else bpe.bpe()
    t.known.clear()
    like = packing.tokens()
    for text in ("x" * 5000 + " one two", "ä" * 300 + " two", " ".join(f"w{i}" for i in range(200)), "x" * 5000 + " three"):
        assert t.encode(text).tolist() == like(text).tolist()
        assert all(len(p) <= bpe.LONG for p in t.known)
    assert len(t.known) <= 250


def test_bpe_odd(spark, odd, none):
    assert bpe.round_trip(none).count() == 0
    got = bpe.round_trip(odd).collect()
    assert len(got) == odd.count()
    want = {hashlib.sha256((r.text or "").encode()).hexdigest() for r in odd.collect()}
    assert {r.decoded_sha256 for r in got} == want
    back = bpe.decoded(bpe.encoded(odd))
    assert sorted(r.text for r in back.collect()) == sorted(r.text or "" for r in odd.collect())
    assert bpe.encoded(odd, offsets=True).columns == ["doc_id", "ids", "starts", "ends"]


# -- FLAC -------------------------------------------------------------------------------------------------------------


def payloads():
    rng = random.Random(3)
    return [bytes(64), b"\x80" * 4096, bytes(rng.randrange(256) for _ in range(3008)), (b"plain text, words and words. " * 300)[:8192], bytes([0, 255] * 1024), bytes([128] * 1000 + [0] * 24 + [255] * 128)]


def test_flac_round_trip_scalar_and_seek():
    p = payloads()
    s = flac.encode_many(p)
    assert flac.decode_many(s) == p
    for a, b in zip(p, s):
        want = np.frombuffer(a, np.uint8).astype(int) - 128
        assert (flac.decode_stream(b) == want).all()
        for at in (0, 63, len(a) // 2):
            assert (flac.read_at(b, at, 100) == want[at : at + 100]).all()
    assert len(s[1]) < 200 and len(s[3]) < len(p[3]) * 1.05
    kinds = set()
    for b in s:
        m = flac.read_meta(b)
        _, _, h = flac._parse_header(b, m["frames_at"])
        kinds.add(b[m["frames_at"] + h] >> 1)
    assert 0 in kinds and 1 in kinds and any(k >= 8 for k in kinds)


def test_flac_finds_damage():
    s = bytearray(flac.encode_many([b"some text to keep " * 300])[0])
    s[-20] ^= 4
    with pytest.raises(flac.BadStream):
        flac.decode_many([bytes(s)])
    with pytest.raises(flac.BadStream):
        flac.decode_stream(bytes(s))


def test_flac_general_frames():
    """Partitions, escape codes, wide Rice parameters and long linear predictors, which the writer doesn't make."""

    class Bits:
        def __init__(self):
            self.s = ""

        def put(self, v, n):
            self.s += format(v & ((1 << n) - 1), f"0{n}b") if n else ""

    n, order = 64, 12
    rng = random.Random(5)
    x = [rng.randrange(-100, 100) for _ in range(n)]
    coef, shift = [rng.randrange(-9, 9) for _ in range(order)], 4
    res = [x[i] - (sum(c * x[i - 1 - j] for j, c in enumerate(coef)) >> shift) for i in range(order, n)]
    b = Bits()
    b.put(0, 1), b.put(32 + order - 1, 6), b.put(0, 1)
    for v in x[:order]:
        b.put(v, 8)
    b.put(6, 4), b.put(shift, 5)
    for c in coef:
        b.put(c, 7)
    b.put(1, 2), b.put(1, 4)  # five-bit parameters, two partitions
    b.put(31, 5), b.put(12, 5)
    for v in res[: 32 - order]:
        b.put(v, 12)
    b.put(4, 5)
    for v in res[32 - order :]:
        u = (v << 1) ^ (v >> 31)
        b.s += "0" * (u >> 4) + "1"
        b.put(u, 4)
    body = b.s + "0" * (-len(b.s) % 8)
    frame = flac._frame_header(7, n) + int(body, 2).to_bytes(len(body) // 8, "big")
    crc = int(flac.crc16_lanes(np.frombuffer(frame, np.uint8), np.array([0]), np.array([len(frame)]))[0])
    got, end = flac.decode_frame(frame + crc.to_bytes(2, "big"), 0)
    assert got.tolist() == x and end == len(frame) + 2


def test_flac_odd(spark, odd, none):
    read = lambda docs: flac.read_back(spark.read.parquet(flac.store(docs)))
    assert read(none).count() == 0
    got = read(odd).collect()
    want = sorted((hashlib.sha256(p).hexdigest(), n, zlib.crc32(p[-64:])) for p, n in (flac.payload_of(r.text) for r in odd.collect()))
    assert sorted((r.payload_sha256, r.n_bytes, r.tail_crc32) for r in got) == want
    assert len({r.media_sha256 for r in got if r.doc_id in (5, 6)}) == 1
    blocks = flac.pcm_blocks(flac.encoded(odd)).groupBy("doc_id").agg(F.sum("samples").alias("n"))
    assert {r.doc_id: r.n for r in blocks.collect()}[4] == 300_032
    assert {r.doc_id: r.pcm_blocks for r in got}[4] == -(-300_032 // flac.BLOCK)
    pcm = flac.pcm_blocks(flac.encoded(odd).where("doc_id = 4"), 1000).where("sample_offset = 5000").first().pcm
    assert bytes(x ^ 0x80 for x in pcm) == ("word " * 200).encode()


# -- packing ----------------------------------------------------------------------------------------------------------


def test_best_fit_against_plain_search():
    rng = random.Random(4)
    for _ in range(60):
        top = rng.choice([7, 16, 33])
        lengths = [rng.randrange(1, top + 1) for _ in range(rng.randrange(40))]
        room, want = [], []
        for i in sorted(range(len(lengths)), key=lambda i: (-lengths[i], i)):
            fit = [(r, k) for k, r in enumerate(room) if r >= lengths[i]]
            least = min(fit)[0] if fit else None
            want.append(least)
            if fit:
                k = next(k for r, k in fit if r == least)
                room[k] -= lengths[i]
            else:
                room.append(top - lengths[i])
        rows = packing.best_fit_decreasing(lengths, top)
        assert sorted(i for r in rows for i in r) == list(range(len(lengths)))
        assert all(sum(lengths[i] for i in r) <= top for r in rows) and len(rows) == len(room)


def test_packing_is_lossless(spark, odd, none):
    assert packing.packed(none).count() == 0
    encode = packing.tokens()
    docs = odd.where("doc_id is not null").dropDuplicates(["doc_id"])
    pieces = {}
    rows = packing.packed(docs, 64, group_bytes=2000).collect()
    for r in rows:
        ids, pos = np.frombuffer(r.input_ids, "<u2"), np.frombuffer(r.position_ids, "<u2")
        assert len(ids) == 64 and r.cu_seqlens[0] == 0 and r.cu_seqlens[-1] == r.n_tokens
        for d, at, a, b in zip(r.doc_ids, r.piece_starts, r.cu_seqlens, r.cu_seqlens[1:]):
            pieces.setdefault(d, []).append((at, ids[a:b].tolist()))
            assert pos[a:b].tolist() == list(range(b - a))
    for r in docs.collect():
        assert [x for _, p in sorted(pieces.get(r.doc_id, [])) for x in p] == encode(r.text or "").tolist()


def test_packing_rows_do_not_depend_on_splits(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    docs.unionByName(docs.limit(50)).write.parquet(str(tmp_path / "d"))
    docs = spark.read.parquet(str(tmp_path / "d"))
    one = packing.read_packed(spark, packing.write_packed(docs, group_bytes=200_000)).orderBy("pack_id").collect()
    old = {k: spark.conf.get(k) for k in ("spark.sql.files.maxPartitionBytes", "spark.sql.shuffle.partitions")}
    spark.conf.set("spark.sql.files.maxPartitionBytes", "50k")
    spark.conf.set("spark.sql.shuffle.partitions", "7")
    try:
        assert packing.packed(docs, group_bytes=200_000).orderBy("pack_id").collect() == one
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)
    assert sum(r.n_tokens for r in one) > 0.9 * packing.LENGTH * len(one) and len({r.pack_id for r in one}) == len(one)
    encode = packing.tokens()
    parts = {}
    for r in one:
        ids = np.frombuffer(r.input_ids, f"<u{r.id_width}")
        for *place, s, a, b in zip(r.piece_files, r.piece_rows, r.piece_starts, r.cu_seqlens, r.cu_seqlens[1:]):
            parts.setdefault(tuple(place), []).append((s, ids[a:b].tolist()))
    got = sorted([x for _, p in sorted(v) for x in p] for v in parts.values())
    assert got == sorted(e for r in docs.collect() if (e := encode(r.text or "").tolist()))  # repeated rows each by itself


def test_packing_widths(spark):
    docs = spark.createDataFrame([(1, " a" * 90_000), (2, " b c" * 20_000)], "doc_id long, text string")
    rows = packing.packed(docs, 100_000).collect()
    assert sum(r.n_tokens for r in rows) == 130_000
    for r in rows:
        assert (r.id_width, r.position_width) == (2, 4)
        pos = np.frombuffer(r.position_ids, "<u4")
        assert all(pos[a:b].tolist() == list(range(b - a)) for a, b in zip(r.cu_seqlens, r.cu_seqlens[1:]))
    assert packing.width(1 << 16) == 2 and packing.width((1 << 16) + 1) == 4
    wide = np.array([65_535, 65_536, 1 << 20], "<u4")
    (b,) = packing._rows([(9, 1, 2, 0, wide)], 4, 3, 4, 2)
    assert np.frombuffer(b.column(2)[0].as_py(), "<u4").tolist() == [*wide.tolist(), 0] and b.column(0)[0].as_py() == 3 << 32


# -- classifiers ------------------------------------------------------------------------------------------------------


def test_langid_held_out(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = langid.op5_langid(spark, sf).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").toPandas()
    assert (got.lang == got.lang_pred).mean() > 0.95 and got.accepted.mean() > 0.97 and got.score.between(0, 1).all()


def test_langid_learns_short_texts_within_its_bound(spark):
    rng = random.Random(3)
    words = {"en": ["the", "house", "stands", "near", "water", "and", "wind"], "fr": ["la", "maison", "est", "près", "de", "l'eau", "et", "vent"]}
    rows = [(None, " ".join(rng.choice(words[x]) for _ in range(n)), x) for x, n in (("en", 300), ("fr", 12)) for _ in range(300)]
    rows += [(None, "copy of one text " * 400, "en")] * 4000 + [(None, "à " * 5, "und"), (1, None, "fr")]
    model = dict(langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string")))
    assert set(model) == {"en", "fr"} and all(0 < len(x) <= langid.DICT_BYTES for x in model.values())
    assert model["en"].count(b"copy of one text copy of one text " * 40) <= 2  # 4,000 rows, one text
    z = langid.Sizer(list(model.items()))
    assert z.judge("la maison et l'eau")[0] == "fr" and z.judge("the house and wind")[0] == "en"


def test_langid_margin_does_not_shrink_with_length(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    z = langid.Sizer(langid.train(langid.training_rows(docs)))
    words = " ".join(r.text for r in docs.where("lang = 'en' and n_chars > 500").limit(200).collect() if r.text).split()
    rng = random.Random(4)
    rng.shuffle(words)
    short, long = " ".join(words[:3000]), " ".join(rng.choices(words, k=1_200_000))
    (a, _, m), (b, _, n) = z.judge(short), z.judge(long)
    assert a == b == "en" and n > 5 * langid.MIN_MARGIN and n > m / 4


def test_langid_query_against_plain_compression(spark, small):
    import zstandard

    docs = spark.read.parquet(f"{small}/documents.parquet")
    model = langid.train(langid.training_rows(docs))
    got = {r.doc_id: r for r in langid.op5_langid(spark, small).collect()}
    assert len(got) == docs.count()
    for r in docs.collect():
        raw, sizes = (r.text or "").lower().encode(), []
        for _, content in model:
            d = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            z = zstandard.ZstdCompressor(level=langid.LEVEL, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False)
            sizes.append(sum(len(z.compress(raw[i : i + langid.BLOCK])) for i in range(0, len(raw), langid.BLOCK)))
        letters = any(c.isalpha() for c in r.text or "")
        assert got[r.doc_id].lang_pred == (model[sizes.index(min(sizes))][0] if letters else "und")
        assert got[r.doc_id].held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) and 0 <= got[r.doc_id].score <= 1


def test_langid_odd(spark, odd, none):
    model = langid.train(langid.training_rows(none))
    assert model == [] and langid.predicted(odd, model).where("lang_pred <> 'und'").count() == 0
    model = [("en", b"the and of to in that"), ("fr", "le la les été".encode())]
    got = {(r.doc_id): r for r in langid.predicted(odd, model).collect()}
    assert got[2].lang_pred == got[3].lang_pred == got[7].lang_pred == "und" and got[2].score == 0
    assert langid.predicted(none, model).count() == 0
    assert langid.accepted(odd, model).columns == odd.columns and langid.accepted(none, model).count() == 0


def test_quality_held_out(spark, sf):
    y = spark.read.parquet(f"{sf}/labels.parquet").select("doc_id", "quality")
    got = quality.op6_quality(spark, sf).where("held_out").join(y, "doc_id").toPandas()
    assert (got.predicted == got.quality).mean() > 0.93
    good, bad = got[got.quality == 1].score, got[got.quality == 0].score
    assert np.mean([(a > b) + (a == b) / 2 for a in good for b in bad]) > 0.9


def plain_buckets(text):
    """Every feature one by one, in plain integers."""
    full = (1 << 64) - 1

    def bucket(h, kind):
        h = (h + kind) * int(quality.SPREAD) & full
        return ((h ^ (h >> 29)) * int(quality.SHIFT) & full) >> (64 - quality.BITS)

    words = [w.decode() for w in (text or "").encode().split()]
    crc = [zlib.crc32(w.encode()) for w in words]
    out = [bucket(c, 1) for c in crc]
    out += [quality.AGAIN if a == b else bucket((a * int(quality.SHIFT) + b) & full, 8) for a, b in zip(crc, crc[1:])]
    for w in words:
        for n in quality.GRAMS:
            for i in range(len(w) + 3 - n):
                h = 0
                for c in f" {w} "[i : i + n]:
                    h = (h * int(quality.SHIFT) + ord(c)) & full
                out.append(bucket(h, n))
    return sorted(out)


def test_quality_features_of_whole_texts(monkeypatch):
    texts = ["", None, "a", " a  b\tb\n日本語のとても長い言葉 x", "ab海" * 50, "one two two three " * 30, "é" * 100 + " z " + "y" * 40]
    want = [plain_buckets(t) for t in texts]
    for piece, block in ((1 << 20, 1 << 18), (7, 5), (1, 4), (64, 1000)):
        monkeypatch.setattr(quality, "PIECE", piece)
        monkeypatch.setattr(quality, "BLOCK", block)
        for t, w in zip(texts, want):
            assert sorted(int(x) for f in quality.features(t) for x in f) == w, (piece, block, t)
    s = quality.Scorer(np.arange(quality.BUCKETS, dtype=np.float32), 0.5)
    assert s.log_odds(texts[3]) == pytest.approx(0.5 + np.mean(want[3])) and s.log_odds("") == 0.5


def test_quality_reads_words_of_any_length():
    ends = ("海" * 40 + "天地玄黃" * 30, "海" * 40 + "junkjunk" * 30)  # the first 64 bytes are the same
    s = quality.Scorer(*quality.train([(ends[0] + str(i), 1) for i in range(20)] + [(ends[1] + str(i), 0) for i in range(20)]))
    assert s.score(ends[0] + "new") > 0.9 and s.score(ends[1] + "new") < 0.1


def test_quality_odd(spark, odd, none):
    numbers, bias = quality.train([])
    assert set(r.score for r in quality.scored(odd, numbers, bias).collect()) == {0.5}
    assert quality.scored(none, numbers, bias).count() == 0
    labels = spark.createDataFrame([(1, 1), (4, 0), (4, None), (None, 1), (99, 0)], "doc_id long, quality int")
    numbers, bias = quality.fit(labels, odd)
    assert quality.accepted(odd, numbers, bias).columns == odd.columns and quality.accepted(none, numbers, bias).count() == 0
    s = quality.Scorer(numbers, bias)
    f = plain_buckets("word word two")
    assert quality.AGAIN in f and s.log_odds("word word two") == pytest.approx(bias + np.mean([numbers[i] for i in f]), abs=1e-5)


def test_quality_query_against_plain_scores(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    numbers, bias = quality.fit(spark.read.parquet(f"{small}/labels.parquet"), docs)
    got = {r.doc_id: r for r in quality.op6_quality(spark, small).collect()}
    assert len(got) == docs.count()
    for r in docs.collect():
        odds = bias + float(np.mean([numbers[i] for i in plain_buckets(r.text)] or [0], dtype=np.float64))
        row = got[r.doc_id]
        assert row.score == pytest.approx(1 / (1 + np.exp(-odds)), abs=1e-5) and row.predicted == int(row.score >= 0.5)
        assert row.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1)


# -- nearest neighbours -----------------------------------------------------------------------------------------------


def brute(x, ids, every=20, top=20):
    out = {}
    for i in np.flatnonzero(ids % every == 0):
        s = (x.astype(float) * x[i].astype(float)).sum(1)
        o = [j for j in np.lexsort((ids, -s)) if ids[j] != ids[i]][:top]
        out[int(ids[i])] = [(int(ids[j]), s[j]) for j in o]
    return out


def test_ann_recall(spark, sf):
    e = spark.read.parquet(f"{sf}/embeddings.parquet").toPandas()
    want = brute(np.array(e.embedding.tolist(), np.float32), e.vec_id.to_numpy())
    got = {}
    for r in ann.op7_ann(spark, sf).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    hit = sum(len({v for v, _ in got[q]} & {v for v, _ in w}) for q, w in want.items())
    assert hit / sum(map(len, want.values())) >= 0.95 and set(got) == set(want)
    assert all(abs(s - dict(want[q]).get(v, s)) < 1e-9 for q, g in got.items() for v, s in g)


def test_ann_recall_where_reranking_is_a_small_part(spark):
    sf = "/root/testdata/sf0.1"
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").orderBy("vec_id").collect()
    x, ids = np.array([r.embedding for r in rows], np.float64), np.array([r.vec_id for r in rows])
    want = brute(x, ids)
    df = spark.read.parquet(f"{sf}/embeddings.parquet")

    def recall(found):
        got = {}
        for r in found.collect():
            got.setdefault(r.query_id, set()).add(r.vec_id)
        return np.mean([len(got[q] & {v for v, _ in w}) / len(w) for q, w in want.items()])

    assert 8 * ann.RERANK <= len(rows) and recall(ann.op7_ann(spark, sf)) >= 0.95
    half, all_ = (recall(ann.search(df, F.col("vec_id") % 20 == 0, probes=p)) for p in (128, 256))
    assert 0.8 <= half <= all_ and all_ >= 0.95


def test_ann_odd(spark):
    rng = np.random.default_rng(1)
    rows = [(i, [float(v) for v in rng.normal(size=4).astype("float32")]) for i in range(1, 30)]
    rows += [(i, [1.0, 2.0, 0.0, 1.0]) for i in range(40, 81)] + [(100, None), (120, [0.0] * 4), (140, [1.0, None, 0.0, 0.0]), (160, [float("nan"), 0.0, 0.0, 1.0]), (180, [1.0, 2.0]), (None, [1.0, 1.0, 1.0, 1.0]), (40, [1.0, 2.0, 0.0, 1.0])]
    df = spark.createDataFrame([(i, v, 0, "x") for i, v in rows], "vec_id long, embedding array<float>, label int, score string")
    got = {}
    for r in ann.search(df, F.col("vec_id") % 20 == 0).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append(r.vec_id)
    ok = sorted({(i, tuple(v)) for i, v in rows if i is not None and v and len(v) == 4 and all(x is not None and np.isfinite(x) for x in v) and any(v)})
    want = brute(np.array([v for _, v in ok], np.float32), np.array([i for i, _ in ok]))
    assert got == {q: [v for v, _ in w] for q, w in want.items()}
    assert ann.search(df.limit(0), F.col("vec_id") % 20 == 0).count() == 0


def test_ann_is_exact_on_any_vectors(spark, monkeypatch):
    monkeypatch.setattr(ann, "CODE_BLOCK", 700)
    rng = np.random.default_rng(6)
    x = rng.normal(size=(2100, 48))
    ids = np.arange(len(x))
    for scale in (np.full((len(x), 1), 1e25), np.exp(rng.normal(size=(len(x), 1)))):
        v = (x * scale).astype(np.float32)
        df = spark.createDataFrame(list(zip(ids.tolist(), v.tolist())), "vec_id long, embedding array<float>")
        got = {}
        for r in ann.search(df, F.col("vec_id") % 20 == 0, rerank=30).orderBy("query_id", "rank").collect():
            got.setdefault(r.query_id, []).append((r.vec_id, r.score))
        want = brute(v, ids)
        assert {q: [i for i, _ in g] for q, g in got.items()} == {q: [i for i, _ in w] for q, w in want.items()}
        assert all(s == pytest.approx(t, rel=1e-12, abs=1e-12) for q, g in got.items() for (_, s), (_, t) in zip(g, want[q]))


def test_ann_scores_few_exactly_where_codes_tell(spark):
    rows = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").orderBy("vec_id").collect()
    x, ids = np.array([r.embedding for r in rows], np.float32), np.array([r.vec_id for r in rows])
    unit, lengths = ann.directions(x)
    books = ann.train_books(unit)
    codes, norms, over = ann.encode(unit, books)
    held = [(np.zeros(0, np.int64), np.zeros(0))] * 40
    assert ann.nearest(held, x[:40], books, (ids, codes, norms, over, lengths, x), 21, 100) < 0.25 * 40 * len(x)


# -- SimHash ----------------------------------------------------------------------------------------------------------


def plain_components(rows):
    """rows: (doc_id, fingerprint)."""
    parent = {i: i for i, _ in rows}

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for (i, a), (j, b) in itertools.combinations(rows, 2):
        if (a ^ b).bit_count() <= 2:
            x, y = sorted((find(i), find(j)))
            parent[y] = x
    return {i: find(i) for i, _ in rows}


def plain_fingerprint(text):
    import re

    import xxhash

    w = re.findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    s = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or ([" ".join(w)] if w else [])
    h = [xxhash.xxh64(x.encode(), seed=42).intdigest() for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0


def test_simhash_brute_force(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").collect()
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.op8_simhash(spark, small).collect()}
    fps = [(r.doc_id, plain_fingerprint(r.text)) for r in docs]
    want = plain_components(fps)
    assert got == {i: (f"{f:016x}", want[i]) for i, f in fps}


def test_simhash_dense_groups_and_chains(spark):
    rng = random.Random(6)
    base = rng.getrandbits(64)
    fps = {base} | {base ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64)) for _ in range(120)}
    chain = rng.getrandbits(64)
    for b in range(0, 40):
        chain ^= 1 << b
        fps.add(chain)
    low = rng.getrandbits(48) << 16
    fps |= {low | rng.getrandbits(16) for _ in range(400)}
    rows = list(enumerate(sorted(fps)))
    rng.shuffle(rows)
    signed = [(i, f - (1 << 64) if f >> 63 else f) for i, f in rows]
    roots = simhash.components(simhash.links(spark.createDataFrame(signed, "rep long, fp long")))
    by_fp = {f: i for i, f in signed}
    root = {i: f for i, f in signed} | {by_fp[r.node]: r.root for r in roots.collect()}
    least = {}
    for i, f in root.items():
        least[f] = min(i, least.get(f, i))
    assert {i: least[f] for i, f in root.items()} == plain_components(rows)


def test_simhash_index_tallies_and_probes():
    for pair in itertools.combinations(range(8), 2):  # whichever two bytes differ, some posting leaves both open
        assert any(not set(pair) & set(keep) for keep in simhash.KEEP)
    rng = np.random.default_rng(2)
    base = rng.integers(0, 1 << 63, dtype=np.uint64)
    x = np.array([base ^ np.uint64(d) for d in (1, 3, 7, 1 << 63 | 1, 1 << 40 | 1 << 41, 0x010101, 0x8001)]) ^ base
    assert simhash._near(x).tolist() == [True, True, False, True, True, False, True]
    keep = simhash.KEEP[0]
    open_ = [56 - 8 * i for i in range(8) if i not in keep]
    fps = np.unique([base & ~np.uint64(sum(255 << o for o in open_)) | np.uint64(sum(int(v) << o for v, o in zip(rng.integers(0, 40, 3), open_))) for _ in range(700)])
    want = {(int(a), int(b)) for a, b in itertools.combinations(fps, 2) if (int(a) ^ int(b)).bit_count() <= 2}
    a, b = simhash._long(keep, fps)
    assert len(fps) > simhash.SHORT and {(int(p), int(q)) for p, q in zip(a, b)} == want
    a, b = simhash._short(np.zeros(len(fps), np.int64), fps)
    assert {(int(p), int(q)) for p, q in zip(a, b)} == want


def test_simhash_null_ids_are_linked_and_deduplicated(spark, monkeypatch):
    # by their text, fingerprints are chosen: 1 - 3 bits by a null row between; two null rows alone; one row alone
    docs = [(1, "0"), (None, "3"), (2, "15"), (None, "0"), (None, str(255 << 40)), (None, str(511 << 40)), (9, str(255 << 20))]
    df = written(spark.createDataFrame(docs, "doc_id long, text string"))
    monkeypatch.setattr(simhash, "fingerprints", lambda d, words=3: simhash.places(d).selectExpr("row.doc_id", "_file", "_row", "cast(row.text as long) fp"))
    got = {(r.fp, r.component_id) for r in simhash.near_duplicates(df).collect()}
    assert got == {(0, 1), (3, 1), (15, 1), (255 << 40, None), (511 << 40, None), (255 << 20, 9)}
    assert sorted(((r.doc_id, r.text) for r in simhash.kept(df).collect()), key=str)[:2] == [(1, "0"), (9, str(255 << 20))] and simhash.kept(df).count() == 3
    monkeypatch.undo()
    copies = spark.createDataFrame([(1, "a b c d"), (None, "a b c d"), (None, "x y z w"), (None, "x y z w"), (None, "X Y z w"), (1, "a b c d")], "doc_id long, text string")
    left = [(r.doc_id, r.text.lower()) for r in simhash.kept(copies).collect()]
    assert sorted(left, key=str) == [(1, "a b c d"), (None, "x y z w")]


def test_simhash_odd(spark, odd, none):
    assert simhash.near_duplicates(none).count() == 0
    got = simhash.near_duplicates(odd).collect()
    assert len(got) == odd.count()
    comp = {r.doc_id: r.component_id for r in got if r.doc_id is not None}
    assert comp[5] == comp[6] == 5 and comp[2] == comp[3] == comp[7] == 2
    kept = simhash.kept(odd)
    assert kept.columns == odd.columns
    left = [r.doc_id for r in kept.collect()]
    assert sorted(x for x in left if x is not None) == [1, 2, 4, 5, 8]


# -- resharding -------------------------------------------------------------------------------------------------------


def test_flow_is_cheapest():
    rng = random.Random(7)
    for _ in range(60):
        m, n = rng.randrange(1, 4), rng.randrange(1, 4)
        supply = [rng.randrange(0, 4) for _ in range(m)]
        cap = [rng.randrange(0, 5) for _ in range(n)]
        if sum(cap) < sum(supply):
            cap[0] += sum(supply) - sum(cap)
        price = [[rng.randrange(0, 5) for _ in range(n)] for _ in range(m)]
        flow = reshard.min_cost_flow(supply, cap, lambda i, j: price[i][j])
        assert [sum(v for (i, _), v in flow.items() if i == k) for k in range(m)] == supply
        assert all(sum(v for (_, j), v in flow.items() if j == k) <= cap[k] for k in range(n))
        units = [i for i, s in enumerate(supply) for _ in range(s)]
        best = min((sum(price[i][j] for i, j in zip(units, to)) for to in itertools.product(range(n), repeat=len(units)) if all(to.count(j) <= cap[j] for j in range(n))), default=0)
        assert sum(price[i][j] * v for (i, j), v in flow.items()) == best


def test_reshard_laws(spark, sf):
    p = reshard.op9_reshard(spark, sf).toPandas()
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    assert all(s == len((docs[d] or "").encode()) + 8 and c == zlib.crc32((docs[d] or "").encode()) for d, s, c in zip(p.doc_id, p["size"], p.text_crc32))
    sizes = p.groupby("shard")["size"].sum()
    assert len(sizes) == 24 and sizes.max() - sizes.min() < 0.02 * sizes.mean()
    for _, g in p.groupby("shard"):
        assert sorted(g.slot) == list(range(len(g)))
    old = p.groupby("old_shard")["size"].sum()
    least = sum(max(0, s - p["size"].sum() / 24) for s in old)
    moved = p[p.old_shard != p.shard]["size"].sum()
    assert moved <= 1.05 * least


def test_reshard_odd_and_rewrite(spark, odd, none):
    assert reshard.placement(none).count() == 0
    odd = written(odd)
    p = written(reshard.placement(odd, 3, 2))
    assert p.count() == odd.count()
    for s in {r.shard for r in p.collect()}:
        slots = [r.slot for r in p.where(F.col("shard") == s).collect()]
        assert sorted(slots) == list(range(len(slots)))
    path = reshard.rewrite(odd, p)
    back = spark.read.parquet(path)
    touched = {x for r in p.collect() if r.shard != r.old_shard for x in (r.shard, r.old_shard)}
    assert {(r.shard, r.slot) for r in back.collect()} == {(r.shard, r.slot) for r in p.collect() if r.shard in touched}
    text = {(r.shard, r.slot): (r.doc_id, zlib.crc32((r.text or "").encode())) for r in back.collect()}
    assert all(text[r.shard, r.slot] == (r.doc_id, r.text_crc32) for r in p.collect() if r.shard in touched)
    assert back.columns == [f"{c}_before" if c in ("shard", "slot") else c for c in odd.columns] + ["slot", "shard"]
    with pytest.raises(ValueError):
        reshard.rewrite(odd.limit(3), p)


def test_reshard_reads_its_rows_from_written_shards(spark, sf, odd, monkeypatch):
    paths = []
    rewrite = reshard.rewrite
    monkeypatch.setattr(reshard, "rewrite", lambda *a: paths.append(rewrite(*a)) or paths[-1])
    assert reshard.op9_reshard(spark, sf).count() == 1000 and len(paths) == 1
    assert spark.read.parquet(paths[0]).select("shard").distinct().count() == 24
    odd = written(odd)
    for old, shards in ((2, 3), (1, 1)):  # with one shard nothing moves
        rows = reshard.resharded(odd, shards=shards, old_shards=old)
        p = reshard.placement(odd, shards, old)
        key = lambda r: (r.shard, r.slot)
        want = [(r.doc_id, r.text_crc32, r.old_shard) for r in sorted(p.collect(), key=key)]
        assert [(r.doc_id, zlib.crc32((r.text or "").encode()), r.old_shard) for r in sorted(rows.collect(), key=key)] == want


def test_reshard_spreads_rows_alike(spark, monkeypatch):
    monkeypatch.setattr(reshard, "BLOCK_ROWS", 20)
    blocks = []
    moved = reshard._moved
    monkeypatch.setattr(reshard, "_moved", lambda rows, *a: blocks.append(rows.groupBy(*reshard.BLOCK).count().agg(F.max("count")).first()[0]) or moved(rows, *a))
    docs = spark.createDataFrame([(None, "same")] * 2000 + [(i, "x" * i) for i in range(200)], "doc_id long, text string")
    p = reshard.placement(docs, 5, 4).toPandas()
    assert max(blocks) < 300 and len(p) == 2200
    sizes = p.groupby("shard")["size"].sum()
    assert sizes.max() - sizes.min() < 0.02 * sizes.mean()


# -- WARC -------------------------------------------------------------------------------------------------------------


def test_warc_odd_pages(spark):
    long = "x\r\n\r\nWARC/1.1\r\n\r\n" * 20
    rows = [(5, "http://a/b c", long), (3, "http://a", long), (9, None, long), (1, "u\r\nEvil: 1", "short"), (2, "u", "short"), (7, "u", None), (8, "u", ""), (None, "u", long), (3, "again", long), (11, "u", "é" * 50), (12, "u", "é" * 50)]
    pages = spark.createDataFrame([(*r, "d", 1) for r in rows], "page_id long, url string, html string, digest string, original int")
    path = warc.write_archives(pages)
    got = warc.resolved(written(warc.read_archives(spark, path)))
    want = []
    for i, _, h in rows:
        b = (h or "").encode()
        o = min((j for j, _, g in rows if j is not None and g == h), default=None) if len(b) >= 100 else None
        want.append((i, len(b), hashlib.sha256(b).hexdigest(), "revisit" if o is not None and o != i else "response", o if o != i else None))
    key = lambda r: tuple((x is None, x) for x in r)
    assert sorted(((r.page_id, r.payload_bytes, r.digest, r.record_type, r.refers_to) for r in got.collect()), key=key) == sorted(want, key=key)
    assert warc.read_archives(spark, warc.write_archives(pages.limit(0))).count() == 0
    plain = warc.write_archives(pages, compression="none")
    assert warc.read_archives(spark, plain).where("intact").count() == len(rows)
    with pytest.raises(ValueError):
        warc.write_archives(pages, compression="lz4")


def test_warc_records_can_be_sought(spark, monkeypatch):
    import gzip

    monkeypatch.setattr(warc, "FILE_BYTES", 20_000)
    rows = [(i, f"http://h/{i}", f"<p>{'text %d ' % (i % 40) * 60}</p>") for i in range(300)]
    path = warc.write_archives(spark.createDataFrame(rows, "page_id long, url string, html string"), date="2020-02-03T04:05:06Z")
    files = {r.path: bytes(r.content) for r in spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).collect()}
    assert len(files) > 8  # archives are bounded
    for data in files.values():
        all_ = list(warc.parse(warc.opened(data)))
        assert b"".join(c for _, c in warc.opened(data)) == gzip.decompress(data) and all_[0][0]["warc-type"] == "warcinfo"
        assert {h["warc-date"] for h, _, _ in all_} == {"2020-02-03T04:05:06Z"}
        for h, block, at in all_:
            assert warc.record_at(data, at) == (h, block) and h["warc-block-digest"] == "sha256:" + hashlib.sha256(block).hexdigest()
    found = warc.read_archives(spark, path).collect()
    assert len(found) == 300 and all(r.intact and warc.record_at(files[r.file], r.position)[0]["x-page-id"] == str(r.page_id) for r in found)
    assert sum(r.record_type == "response" for r in found) == 40
    broken = bytearray(next(iter(files.values())))
    broken[len(broken) // 2] ^= 1
    with pytest.raises((zlib.error, ValueError)):
        list(warc.parse(warc.opened(bytes(broken))))


def test_warc_large_records_and_foreign_archives():
    import gzip

    html = random.Random(1).randbytes(20 << 20)
    data = warc.members(warc.page_record(1, None, html, None, "d")) + warc.members(warc.page_record(2, "u", b"", 1, "d"))
    assert data.endswith(b"\0") and gzip.decompress(data).count(b"WARC/1.1\r\n") >= 2
    (h, block, at), (g, _, next_) = warc.parse(warc.opened(data))
    assert at == 0 and block.endswith(html) and h["warc-target-uri"] == "urn:page:1" and warc.record_at(data, next_)[0] == g
    one = gzip.compress(gzip.decompress(data))  # all records in one member
    assert [x[0]["x-page-id"] for x in warc.parse(warc.opened(one))] == ["1", "2"]


def test_rows_settle_in_batches_of_files(spark, tmp_path):
    from pagesections.llm.common import places, settled, stored

    rows = [(i, f"t{i}", "m", i, "x", 5) for i in range(200)]
    spark.createDataFrame(rows, "id long, text string, _metadata string, `_row` int, `a.b` string, row int").repartition(9).write.parquet(str(tmp_path / "d"))
    docs = spark.read.parquet(str(tmp_path / "d"))
    assert stored(docs) is docs and stored(docs.where("id > 3")) is not docs
    placed = places(docs)
    assert placed.select("_file", "_row").distinct().count() == 200 and placed.select("_file").distinct().count() == 9
    some = written(placed.where("row.id % 3 = 0").select("_file", "_row", placed["row.id"].alias("mark")))
    for bound in (1 << 30, 64 * 20, 1):
        gone = settled(placed, some.drop("mark"), "left_anti", bound=bound).select("row.*")
        assert gone.columns == docs.columns and sorted(r.id for r in gone.collect()) == [i for i in range(200) if i % 3]
        both = settled(placed, some, "left", bound=bound).select("row.id", "mark").collect()
        assert sorted((r.id, r.mark) for r in both) == [(i, None if i % 3 else i) for i in range(200)]


def test_look_up_hot_and_cold(spark):
    rows = written(spark.range(30_000).select(F.col("id"), F.when(F.col("id") % 3 == 0, F.lit(0)).when(F.col("id") % 7 == 0, F.lit(None)).otherwise(F.col("id")).alias("k")))
    keyed = rows.groupBy("k").agg(F.count("*").alias("n"), F.min("id").alias("first"))
    out = look_up(rows, keyed, "k", "n", 30_000)
    assert out.count() == 30_000 and out.where("k = 0 and first <> 0").count() == 0 and out.where("k > 0 and first <> id").count() == 0
