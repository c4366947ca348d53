"""The training-data operators against brute force, round trips and held-out accuracy."""

import gzip
import hashlib
import json
import struct
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from quietcells import _tokenizer_assets
from pyspark.sql import functions as F

from quietcells.llm import chat, langid, media, mixing, pieces, quality, rules, simhash, tokenbin, warc, widehash
from quietcells.llm.queries import oracle_sql, queries

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
SF = "/root/testdata/sf0.01"
WORDS = _tokenizer_assets.path("word_bpe_49k.json")
PIECES = _tokenizer_assets.path("piece_bpe_32k.model")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and blank texts, repeated rows, ties, other scripts, a long text."""
    rows = [
        (1, "the cat sat on the mat and the dog", "en", "a", 5), (1, "the cat sat on the mat and the dog", "en", "a", 5), (2, None, None, None, None), (None, "le chat est sur la table", "fr", "b", 1),
        (3, "", "en", None, 0), (4, "  \n\t ", None, "a", 4), (5, "漢字 한글 Привет 123", "xx", "c", 9), (6, "word " * 30_000, "en", "a", 150_000),
        (7, "a</turn>\\ ### b", "en", "b", 3), (8, "x" * 5000, "en", "b", 5000), (None, None, None, None, None), (9, "\x1cq\x85  z", "en", "a", 4),
    ]
    return spark.createDataFrame(rows, SCHEMA).cache()


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def texts():
    t = pq.read_table(f"{SF}/documents.parquet", columns=["doc_id", "text", "lang"]).to_pydict()
    return list(zip(t["doc_id"], t["text"], t["lang"]))


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_sql(spark, name):
    c = duckdb.connect()
    for t in ("documents", "pages", "conversations"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got, want = queries()[name](spark, SF), c.sql(oracle_sql()[name])
    order = sorted(got.columns)
    assert order == sorted(want.columns)
    plain = lambda rows, cols: sorted((tuple(r[cols.index(x)] for x in order) for r in rows), key=str)
    assert plain([tuple(r) for r in got.collect()], got.columns) == plain(want.fetchall(), list(want.columns))


# --- 1


def test_langid_held_out(spark, docs, texts):
    model = langid.train(docs)
    got = {r.doc_id: r for r in langid.identify(docs, model, spans=True).collect()}
    held = [(d, lang) for d, _, lang in texts if zlib.crc32(str(d).encode()) % 3 == 1]
    assert sum(got[d].lang_pred == lang for d, lang in held) / len(held) > 0.99
    assert all(s.start < s.end <= len(t) for d, t, _ in texts for s in got[d].spans)


def test_langid_mixed_text_and_scripts(spark):
    rows = [(i, "the house is under that big tree " * 4, "en") for i in range(40)] + [(100 + i, "der hund und die katze sind nicht hier " * 4, "de") for i in range(40)] + [(200 + i, "это большой дом под деревом " * 4, "ru") for i in range(40)]
    model = langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    text = "the house is under that tree the house der hund und die katze sind nicht hier und это дом"
    got = langid.identify(spark.createDataFrame([(1, text), (2, "123 !"), (3, None), (4, "שלום עולם")], "doc_id long, text string"), model, spans=True).collect()
    assert [s.lang for s in got[0].spans] == ["en", "de", "ru"]
    assert text[got[0].spans[2].start : got[0].spans[2].end].startswith("это")
    assert [(r.lang_pred, r.score) for r in got[1:3]] == [("und", 0.0)] * 2 and got[3].lang_pred in model["langs"]


def test_viterbi_is_the_best_path():
    rng = np.random.default_rng(5)
    scores = rng.normal(0, 5, (9, 3))
    offsets = np.array([0, 4, 4, 9])
    got = langid.viterbi(scores, offsets, 4.0)
    for lo, hi in ((0, 4), (4, 9)):
        value = lambda path: sum(scores[lo + i, s] for i, s in enumerate(path)) - 4.0 * sum(a != b for a, b in zip(path, path[1:]))
        best = max((tuple(int(x) for x in np.unravel_index(k, (3,) * (hi - lo))) for k in range(3 ** (hi - lo))), key=value)
        assert value(got[lo:hi].tolist()) == pytest.approx(value(best))


def test_langid_edges(spark, odd):
    got = langid.identify(odd, langid.train(odd), keep=tuple(odd.columns))
    assert got.count() == odd.count()
    assert langid.identify(odd.limit(0), langid.train(odd.limit(0))).count() == 0
    assert {r.lang_pred for r in langid.identify(odd, langid.train(odd.limit(0))).collect()} == {"und"}


def test_language_stage_drops_unlearned_scripts_and_languages(spark, docs):
    import corpus_pipeline as p

    other = [
        "שלום עולם זה מסמך שלם בעברית " * 20,
        "ภาษาไทยเป็นภาษาที่มีความสวยงาม " * 20,
        "这是一个完全用中文写的文件 " * 20,
        "Ogni mattina il vecchio pescatore scendeva lungo la spiaggia e guardava le onde che si rompevano sugli scogli, mentre gli uccelli volavano verso l'orizzonte. " * 5,
        "Vanhan kaupungin kadut olivat hiljaisia, ja lumi peitti kattojen punaiset tiilet ennen kuin aurinko ehti nousta metsien takaa. " * 5,
    ]
    rows = spark.createDataFrame([(-1 - i, t, "en", "z", len(t)) for i, t in enumerate(other)], SCHEMA)
    kept = {r.doc_id for r in p.language_id(spark, docs.union(rows), SF).collect()}
    assert not [d for d in kept if d < 0]
    assert len(kept) > 0.99 * docs.count()


# --- 2


def test_quality_held_out(spark, docs, texts):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    got = {r.doc_id: r for r in quality.scores(docs, quality.train(docs, labels)).collect()}
    held = [(r.doc_id, r.quality) for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 4 == 2]
    assert sum(got[d].predicted == y for d, y in held) / len(held) > 0.95
    assert len(got) == len(texts) and all(0 <= r.score <= 1 for r in got.values())


def test_dual_coordinate_descent_reaches_the_optimum():
    rng = np.random.default_rng(2)
    rows = [np.sort(rng.choice(12, 5, replace=False)) for _ in range(40)]
    y = np.where(rng.random(40) < 0.5, 1.0, -1.0)
    scale = rng.normal(0, 1, quality.SLOTS)
    w, b = quality.dual_coordinate_descent(rows, y, scale, sweeps=4000, tol=1e-9)
    x = np.zeros((40, 12))
    for i, r in enumerate(rows):
        x[i, r] = scale[r] / np.sqrt((scale[r] ** 2).sum())
    cost = np.where(y > 0, 0.5 / (y > 0).mean(), 0.5 / (y < 0).mean())
    value = lambda v, c: 0.5 * (v @ v + c * c) + (cost * np.maximum(0, 1 - y * (x @ v + c))).sum()
    best = value(w[:12], b)
    assert all(value(w[:12] + rng.normal(0, 0.01, 12), b + rng.normal(0, 0.01)) >= best - 1e-6 for _ in range(200))


def test_indicators_do_not_depend_on_pieces(monkeypatch):
    text = "The cat, the CAT!! 12 345 the the the\n***ab*** " * 20
    whole = quality.Indicators()(text).tolist()
    monkeypatch.setattr(quality, "PIECE", 37)
    assert quality.Indicators()(text).tolist() == whole


def test_quality_edges(spark, odd):
    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 0), (2, 0, 1), (3, None, None), (None, 1, 0)], "doc_id long, quality int, toxic int")
    assert quality.scores(odd, quality.train(odd, labels)).count() == odd.count()
    model = quality.train(odd.limit(0), labels.limit(0))
    assert {r.score for r in quality.scores(odd, model).collect()} == {0.5}


# --- 3


def test_crc32c():
    assert tokenbin.Crc32c()([b"123456789", b""]).tolist() == [0xE3069283, 0]


def test_token_records(spark, odd, docs, texts):
    root, index = tokenbin.write(docs, WORDS)
    back = {r.doc_id: r for r in tokenbin.read(root, index).collect()}
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(WORDS)
    want = {d: e.ids + [2] for (d, _, _), e in zip(texts, t.encode_batch([x for _, x, _ in texts], add_special_tokens=False))}
    assert {d: list(r.ids) for d, r in back.items()} == want
    start = 0
    for r in sorted(queries()["op3_tokenbin"](spark, SF).collect(), key=lambda r: r.doc_id):
        ids = want[r.doc_id]
        assert (r.start, r.n_tokens, r.ids_crc32) == (start, len(ids), zlib.crc32(struct.pack(f"<{len(ids)}I", *ids)))
        start += len(ids)
    root, index = tokenbin.write(odd, WORDS)
    assert tokenbin.read(root, index).count() == odd.count()
    root, index = tokenbin.write(odd.limit(0), WORDS)
    assert tokenbin.read(root, index).count() == 0


def test_words_encode_like_whole_texts(texts):
    odd = ["a b   c", "\x1cfoo\x1d bar", "ΑΣ ΟΔΟΣ σ", "é ́x", "<|endoftext|> a<|startoftext|>b", "don't THEY'LL.", "x\x85y", "日本 語 😀", "ﬁ İstanbul ß ÿ Ÿ", "", "a|b | c", "1234 5.6, x. ...", "é É"]
    odd += ["<|EndOfText|> <| x", "abc.,% de!' fg''s it's's xyz'", None, " lead", "trail \n"]
    a, b = tokenbin.Encoder(WORDS, True), tokenbin.Encoder(WORDS, False)
    some = pa.array(odd + [t for _, t, _ in texts[:150]])
    assert a(some) == b(some)
    assert a(some.slice(3, 8)) == b(some)[3:11]
    from tokenizers import Tokenizer

    plain = Tokenizer.from_file(WORDS).encode("hello <|endoftext|> world", add_special_tokens=False).ids
    assert np.frombuffer(a(pa.array(["hello <|endoftext|> world"]))[0], a.dtype).tolist() == plain and 49407 in plain


def test_words_encode_alike_when_the_cache_is_small(texts, monkeypatch):
    some = pa.array([t for _, t, _ in texts[:60]])
    want = tokenbin.Encoder(WORDS, False)(some)
    monkeypatch.setattr(tokenbin, "CACHED_BYTES", 20_000)
    a = tokenbin.Encoder(WORDS, True)
    assert [x for block in tokenbin.blocks(some, 5_000) for x in a(block)] == want


def test_an_id_of_many_rows_is_dealt_over_shards(spark):
    rows = [(7, f"word{i} {i}") for i in range(400)] + [(None, f"none {i}") for i in range(200)] + [(i, "x " * 20_000) for i in range(100)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    root, index = tokenbin.write(docs, WORDS)
    assert index.where("doc_id = 7").select("shard").distinct().count() > 1 and index.where("doc_id is null").select("shard").distinct().count() > 1
    got = tokenbin.read(root, index).collect()
    assert len(got) == len(rows)
    order = [r.doc_id if r.doc_id is not None else -1 for r in sorted(got, key=lambda r: (r.shard, r.start))]
    assert order == sorted(order)


def test_broken_records_are_noticed():
    crc = tokenbin.Crc32c()
    record = bytearray(tokenbin.frame([tokenbin.pack(5, b"\x01\x00\x02\x00", 2)], crc)[0])
    record[-6] ^= 1
    with pytest.raises(ValueError):
        tokenbin.unframe([bytes(record)], crc)


# --- 4


def test_warc_splits_and_damage(spark, tmp_path):
    rows = [(i, f"http://x/{i} é", "<p>" + hashlib.sha256(str(i % 7).encode()).hexdigest() * 5) for i in range(60)] + [(None, None, None), (99, "u", "short"), (98, "u", "short"), (5, "http://x/5 é", "<p>" + hashlib.sha256(b"5").hexdigest() * 5)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    files = warc.write(pages, str(tmp_path / "w"))
    assert sorted(files.collect()) == sorted(warc.list_files(spark, str(tmp_path / "w")).collect())
    whole = sorted(map(tuple, warc.read(files).collect()), key=str)
    for split in (64, 501, 4096):
        assert sorted(map(tuple, warc.read(files, split=split).collect()), key=str) == whole
    assert len(whole) == 64 and sum(r[2] == "revisit" for r in whole) == 53
    first = {r[5]: r[0] for r in whole if r[2] == "response"}
    assert all(r[3] == first[r[5]] for r in whole if r[2] == "revisit")
    path = files.first().uri.removeprefix("file://")
    data = bytearray(open(path, "rb").read())
    assert gzip.decompress(bytes(data)).startswith(b"WARC/1.1")
    second = data.find(warc.MAGIC, 40)
    data[second + 20] ^= 0xFF
    open(path, "wb").write(bytes(data))
    assert warc.read(files).count() == 63
    assert warc.read(warc.write(pages.limit(0), str(tmp_path / "none"))).count() == 0


def test_warc_of_another_writer(spark, tmp_path):
    """Record ids without a number, other digests, revisits and blocks without this writer's headers."""
    import base64

    body = "<p>grüße</p>".encode()
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html\r\n\r\n" + body
    sha1 = base64.b32encode(hashlib.sha1(body).digest()).decode()

    def made(kind, block, *headers):
        head = ["WARC/1.0", f"WARC-Type: {kind}", "WARC-Record-ID: <urn:uuid:1f0d3c5e-0000-4000-8000-000000000001>", "WARC-Target-URI: http://x/", *headers, f"Content-Length: {len(block)}"]
        return gzip.compress("\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n")

    (tmp_path / "a.warc.gz").write_bytes(
        made("warcinfo", b"software: x\r\n") + made("request", b"GET / HTTP/1.1\r\n\r\n") + made("response", http, f"WARC-Payload-Digest: sha1:{sha1}")
        + made("revisit", b"HTTP/1.1 304 Not Modified\r\n\r\n", f"WARC-Payload-Digest: sha1:{sha1}", "WARC-Refers-To: <urn:uuid:1f0d3c5e-0000-4000-8000-000000000002>") + made("response", b"plain", "WARC-Payload-Digest: x99:?")
    )
    got = sorted((r.record_type, r.html or "", r.page_id, r.refers_to, r.payload_bytes, r.payload_digest) for r in warc.read(warc.list_files(spark, str(tmp_path)), split=100).collect())
    assert got == [("response", "<p>grüße</p>", None, None, len(body), hashlib.sha256(body).hexdigest()), ("response", "plain", None, None, 5, hashlib.sha256(b"plain").hexdigest()), ("revisit", "", None, None, None, f"sha1:{sha1}")]
    (tmp_path / "a.warc.gz").write_bytes(made("response", http, f"WARC-Payload-Digest: sha1:{sha1[::-1]}"))
    with pytest.raises(Exception, match="digest"):
        warc.read(warc.list_files(spark, str(tmp_path))).collect()


# --- 5


def test_mixing_edges(spark, odd):
    got = mixing.mix(odd).collect()
    assert len(got) == odd.count() and all(r.taken <= 2 * r.size for r in got)
    assert mixing.mix(odd.limit(0)).count() == 0
    assert sorted(map(tuple, mixing.mix(odd.repartition(5)).collect()), key=str) == sorted(map(tuple, got), key=str)


def test_mixed_rows(spark, docs):
    plan = {r.doc_id: r for r in mixing.mix(docs).collect()}
    rows = mixing.mixed_rows(docs).groupBy("doc_id").count().collect()
    kept = {r.doc_id: r["count"] for r in rows}
    assert mixing.mixed_rows(docs).columns == docs.columns
    for d, r in plan.items():
        assert kept.get(d, 0) == -(-r.taken // r.size) if r.size else d not in kept or kept[d] <= 2


# --- 6


def test_chat(spark):
    rows = [(1, 0, "user", "a\\1 ### </turn>\n:"), (1, 1, "assistant", "\\\\2\n\n"), (2, 0, "assistant", "x"), (2, 1, None, None), (None, None, "user", ""), (3, 5, "system", "s"), (3, 6, "user", "u"), (3, 6, "user", "u")]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    made = chat.formatted(turns)
    got = {r.conv_id: r for r in made.withColumn("back", chat.parsed(chat.whole_text(F.col("segments")))).withColumn("loss", chat.loss_text(F.col("segments"))).collect()}
    assert [(r.role, r.text) for r in got[1].back] == [(r[2], r[3]) for r in rows[:2]] and got[1].loss == rows[1][3]
    assert {k: r.valid for k, r in got.items()} == {1: True, 2: False, None: True, 3: False}
    assert [(r.role, r.text) for r in got[2].back] == [("assistant", "x"), ("", "")] and got[3].n_turns == 3
    assert chat.formatted(turns.limit(0)).count() == 0


def test_a_long_conversation_and_columns_that_clash(spark):
    rows = [(1, i, ("user", "assistant")[i % 2], f"turn {i} " + "word </turn> " * (40_000 if i == 3 else 1)) for i in range(2000)]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumns({c: F.lit(0) for c in ("segments", "valid", "n_turns", "loss", "turns")})
    got = chat.formatted(turns).withColumn("back", chat.parsed(chat.whole_text(F.col("segments")))).withColumn("loss", chat.loss_text(F.col("segments"))).first()
    assert got.n_turns == 2000 and got.valid and [(r.role, r.text) for r in got.back] == [(r[2], r[3]) for r in rows]
    assert got.loss == "".join(r[3] for r in rows if r[2] == "assistant")


def test_large_payloads_come_back(spark, tmp_path):
    pages = spark.createDataFrame([(i, "u", "x" * 3_000_000 + str(i % 2)) for i in range(4)], "page_id long, url string, html string").withColumn("uri", F.lit("clash")).withColumn("size", F.lit(1))
    got = {r.page_id: r for r in warc.read(warc.write(pages, str(tmp_path / "w")), split=1000).collect()}
    assert {k: (r.record_type, r.refers_to, r.payload_bytes) for k, r in got.items()} == {0: ("response", None, 3_000_001), 1: ("response", None, 3_000_001), 2: ("revisit", 0, 3_000_001), 3: ("revisit", 1, 3_000_001)}


def test_language_query_rows(spark, texts):
    """The query's rows against a plain evaluation of the same model, word by word."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model, words = langid.train(docs), langid.Words()
    got = {r.doc_id: r for r in queries()["op1_langid"](spark, SF).collect()}
    assert got.keys() == {d for d, _, _ in texts}
    for d, t, _ in texts[::20]:
        starts, ends, scores = langid.word_scores(words, model, t)
        best = [np.zeros(len(model["langs"]))] if not len(scores) else []
        back = []
        for s in scores:  # plain Viterbi
            if not best:
                best.append(s.astype(float))
                continue
            last = best[-1]
            stay = last >= last.max() - langid.SWITCH
            back.append(np.where(stay, np.arange(len(last)), last.argmax()))
            best.append(np.maximum(last, last.max() - langid.SWITCH) + s)
        path = [int(best[-1].argmax())]
        for b in reversed(back):
            path.append(int(b[path[-1]]))
        letters = np.zeros(len(model["langs"]))
        for k, a, z in zip(reversed(path), starts, ends):
            letters[k] += z - a
        assert got[d].lang_pred == (model["langs"][int(letters.argmax())] if len(scores) else langid.UND)
        assert got[d].held_out == (zlib.crc32(str(d).encode()) % 3 == 1) and 0 <= got[d].score <= 1


def test_quality_query_rows(spark, texts):
    """The query's scores against a dense evaluation of the same model."""
    docs, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    model, mark = quality.train(docs, labels), quality.Indicators()
    got = {r.doc_id: r for r in queries()["op2_quality"](spark, SF).collect()}
    assert got.keys() == {d for d, _, _ in texts}
    for d, t, _ in texts[::20]:
        x = np.zeros(quality.SLOTS)
        x[mark(t)] = 1
        norm = np.sqrt(x @ model["r2"].astype(float))
        margin = (x @ model["w"].astype(float) / norm if norm else 0.0) + model["bias"]
        want = 1 / (1 + np.exp(-(model["slope"] * margin + model["offset"])))
        assert got[d].score == pytest.approx(want, abs=1e-9) and got[d].predicted == int(got[d].score >= 0.7) and got[d].held_out == (zlib.crc32(str(d).encode()) % 4 == 2)


def test_piece_query_rows(spark, texts):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    got = {r.doc_id: r for r in queries()["op10_pieces"](spark, SF).collect()}
    want = {d: sp.encode(t or "") for d, t, _ in texts}
    assert {d: (r.n_pieces, r.ids_crc32) for d, r in got.items()} == {d: (len(i), zlib.crc32(",".join(map(str, i)).encode())) for d, i in want.items()}


def test_native_operators_have_no_python(spark):
    for name in ("op6_chat", "op9_rules"):
        plan = queries()[name](spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in plan and "Pandas" not in plan and "Arrow" not in plan


# --- 7


def test_media_round_trip(texts):
    rng = np.random.default_rng(1)
    raw = [media.padded(t.encode()) for _, t, _ in texts[:60]] + [bytes(64), bytes(range(256)), b"\x80" * 127 + b"a", rng.integers(0, 256, 64 * 150, dtype=np.uint8).tobytes(), bytes([128] * 20 + [5] + [128] * 43)]
    made = media.stored(raw, media.Encoder())
    back = media.decoded(made, media.Decoder())
    assert [b for _, b, _ in back] == raw
    for clip, _, shown in back:
        assert (clip.wide, clip.rate) == (64, media.RATE) and shown.shape == (len(clip.frames), media.BINS)
    assert media.stored([raw[3]], media.Encoder())[0] == made[3]


def test_media_without_index_and_broken():
    made = media.stored([media.padded(b"abc" * 3000)], media.Encoder())[0]
    at = made.rfind(b"idx1")
    cut = made[:4] + struct.pack("<I", at - 8) + made[8:at]
    assert media.parse(cut).frames == media.parse(made).frames and len(media.parse(made).frames) > 1
    for bad in (b"", b"RIFF" + made[4:100], made[:300]):
        with pytest.raises(ValueError):
            media.decoded([bad], media.Decoder())


def test_picture_samples():
    """One block of a known picture: a constant coefficient gives constant samples."""
    block = np.full((1, 64), 128, np.uint8)
    block[0, 0] = 128 + 80
    encoder = media.Encoder()
    picture = media.parse_picture(encoder.picture(encoder.intervals(block), 1, 1))
    planes = media.Decoder().coefficients([picture])[0]
    assert planes[0][0, 0] == 80 and (media.samples(planes, picture) == 138).all()


def test_shots():
    a, b = np.zeros(16), np.zeros(16)
    a[2], b[9] = 1, 1
    assert media.shots(np.array([a, a, a, b, b, a])) == [0, 3, 5]
    assert media.shots(np.empty((0, 16))) == []


def test_media_queries(spark, odd):
    rows = media.with_media(odd)
    assert media.digests(rows).count() == odd.count()
    clips = media.clips(rows).where("doc_id = 6").orderBy("shot").collect()
    assert clips[0].start_ms == 0 and all(x.end_ms == y.start_ms for x, y in zip(clips, clips[1:]))
    assert media.digests(media.with_media(odd.limit(0))).count() == 0


def test_media_query_rows(spark, texts):
    """Every column of the query against the texts and a container made apart."""
    got = {r.doc_id: r for r in queries()["op7_media"](spark, SF).collect()}
    assert got.keys() == {d for d, _, _ in texts}
    encoder, decoder = media.Encoder(), media.Decoder()
    for n, (d, t, _) in enumerate(texts):
        r, payload = got[d], media.padded((t or "").encode())
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len((t or "").encode()), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
        if n % 25 == 0:
            made = media.stored([payload], encoder)[0]
            clip, _, shown = media.decoded([made], decoder)[0]
            assert (r.media_bytes, r.media_sha256) == (len(made), hashlib.sha256(made).hexdigest())
            assert r.feature.startswith(f"frames={len(clip.frames)};shots=0") and r.feature.count(",") >= media.BINS - 1


# --- 8


def brute_groups(prints: dict) -> dict:
    values = sorted(set(prints.values()))
    root = {v: v for v in values}

    def find(v):
        while root[v] != v:
            v = root[v]
        return v

    for i, a in enumerate(values):
        for b in values[i + 1 :]:
            if bin((a ^ b) & (1 << 64) - 1).count("1") <= 2:
                root[find(a)] = find(b)
    least: dict = {}
    for d, v in prints.items():
        least[find(v)] = min(d, least.get(find(v), d))
    return {d: least[find(v)] for d, v in prints.items()}


def slow_fingerprint(text: str | None) -> int:
    import xxhash

    words = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").translate(str.maketrans("\t\n\x0b\x0c\r", " " * 5)).split(" ")
    words = [w for w in words if w]
    if not words:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(words[i : i + 3]), 42) for i in range(max(1, len(words) - 2))]
    v = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
    return v - (1 << 64) if v >> 63 else v


def test_fingerprints(texts):
    for t in [t for _, t, _ in texts[:40]] + [None, "", " \n", "One", "one TWO", "a b c", "É é\x1f"]:
        assert simhash.fingerprint(t) == slow_fingerprint(t)


def test_simhash_groups(spark, docs):
    got = simhash.grouped(docs).collect()
    assert {r.doc_id: r.component_id for r in got} == brute_groups({r.doc_id: r.fp for r in got})


@pytest.mark.parametrize("long_list", [1, 3, 1000])
def test_links_of_dense_fingerprints(spark, long_list):
    """Fingerprints around a few centres, so that posting lists are long: both routes give the components of brute force."""
    rng = np.random.default_rng(4)
    centres = rng.integers(-(2**63), 2**63, 4)
    values = {0, -1}
    for c in centres:
        for _ in range(60):
            flips = sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 5), replace=False))
            v = (int(c) ^ flips) & (1 << 64) - 1
            values.add(v - (1 << 64) if v >> 63 else v)
    prints = dict(enumerate(sorted(values)))
    nodes = spark.createDataFrame([(v,) for v in prints.values()], "fp long")
    found = simhash.components(simhash.links(nodes, long_list=long_list))
    roots = {r.node: r.root for r in found.collect()}
    want = brute_groups(prints)
    by_value = {v: d for d, v in prints.items()}
    assert {d: by_value[roots.get(v, v)] for d, v in prints.items()} == want


def test_dedup(spark, odd, docs):
    kept = {r.doc_id for r in simhash.dedup(docs).collect()}
    assert kept == set(brute_groups({r.doc_id: r.fp for r in simhash.grouped(docs).collect()}).values())
    some = simhash.dedup(odd)
    assert some.columns == odd.columns and some.where("doc_id = 1").count() == 1
    assert simhash.dedup(odd.limit(0)).count() == 0


def near_pairs(rows: list[tuple[int, str | None]], least: float = 0.8) -> tuple[dict, list]:
    """Brute force: the smallest id of each set of shingles, and the pairs of different sets that reach the similarity."""
    sets = {d: frozenset(widehash.shingles(t).tolist()) for d, t in rows}
    first: dict = {}
    for d in sorted(sets):
        first.setdefault(sets[d], d)
    return first, [(a, b) for s, a in first.items() for t, b in first.items() if a < b and least * max(len(s), len(t)) <= min(len(s), len(t)) and len(s & t) >= least * len(s | t)]


def test_wide_fingerprints():
    """Equal positional bytes are as frequent as the Jaccard similarity says."""
    rng = np.random.default_rng(11)
    for share in (0.5, 0.8, 0.95):
        both = rng.integers(0, 1 << 63, int(2000 * share)).astype(np.uint64)
        a, b = (np.unique(np.concatenate((both, rng.integers(0, 1 << 63, (2000 - len(both)) // 2).astype(np.uint64)))) for _ in "ab")
        x, y = (np.frombuffer(widehash.fingerprint(s), np.uint8) for s in (a, b))
        assert (x == y).mean() == pytest.approx(widehash.jaccard(a, b), abs=0.13)
    assert widehash.fingerprint(np.empty(0, np.uint64)) == b""


def test_near_copies(spark, odd, docs, texts):
    """No two of the kept documents share 0.8 of their shingles, and only members of such pairs are dropped."""
    import corpus_pipeline as p

    first, near = near_pairs([(d, t) for d, t, _ in texts])
    assert len(near) >= 5
    kept = {r.doc_id for r in dict(p.STAGES)["near_dedup"](spark, docs, SF).collect()}
    assert kept == set(first.values()) - {b for _, b in near}
    some = widehash.dedup(odd)
    assert some.columns == odd.columns and some.where("doc_id = 1").count() == 1
    assert widehash.dedup(odd.limit(0)).count() == 0


def groups_of(n, pairs):
    """The smallest member of each one's group, by brute force."""
    root = list(range(n))
    for _ in range(n):
        before = list(root)
        for a, b in pairs:
            root[a] = root[b] = min(root[a], root[b])
        if root == before:
            return root
    return root


def test_a_large_group_in_which_few_are_alike(spark):
    """Heavily edited copies of one text, far more than fit one block: exactly the pairs of similarity 0.8 are linked, none is left out."""
    rng = np.random.default_rng(13)
    words = [f"w{i}" for i in range(3000)]
    base, rows = rng.choice(words, 150), []
    for k in range(260):
        copy = base.copy()
        copy[rng.choice(150, rng.integers(1, 6), replace=False)] = rng.choice(words, 1)
        rows.append((k, " ".join(copy)))
    first, near = near_pairs(rows)
    want = groups_of(len(rows), near)
    assert len(first) == len(rows) and 20 < len(set(want)) < 240
    for how in ({}, {"tile": 40}):
        found = widehash.grouped(spark.createDataFrame(rows, "doc_id long, text string"), **how).collect()
        least: dict = {}
        for r in found:
            least[r.root] = min(r.doc_id, least.get(r.root, r.doc_id))
        assert [least[r.root] for r in sorted(found, key=lambda r: r.doc_id)] == want


def test_links_of_a_tile():
    """A tile's links connect what all its similar pairs connect, however little of its table fits at once."""
    rng = np.random.default_rng(14)
    base = rng.integers(0, 1 << 63, 100).astype(np.uint64)
    grams = []
    for _ in range(90):
        copy = base.copy()
        at = rng.choice(100, rng.integers(3, 20), replace=False)
        copy[at] = rng.integers(0, 1 << 63, len(at)).astype(np.uint64)
        grams.append(np.unique(copy))
    want = groups_of(90, [(i, j) for j in range(90) for i in range(j) if widehash.jaccard(grams[i], grams[j]) >= 0.8])
    for panel in (widehash.PANEL, 1 << 10):
        with pytest.MonkeyPatch.context() as m:
            m.setattr(widehash, "PANEL", panel)
            a, b = widehash.forest(grams, 0.8)
        assert (a < b).all() and len(a) == 90 - len(set(want))
        assert groups_of(90, list(zip(a.tolist(), b.tolist()))) == want


@pytest.mark.parametrize("long_list", [1, 24])
def test_a_large_group_of_near_copies(spark, long_list):
    """Edited copies of a few texts, in long posting lists: one of each group stays, clean texts stay."""
    rng = np.random.default_rng(12)
    words = [f"w{i}" for i in range(3000)]
    rows = []
    for g in range(3):
        base = rng.choice(words, 300)
        for k in range(70):
            copy = base.copy()
            copy[rng.integers(0, 300, rng.integers(0, 4))] = "edit"
            rows.append((1000 * g + k, " ".join(copy)))
    rows += [(9000 + i, " ".join(rng.choice(words, 120))) for i in range(60)]
    found = widehash.grouped(spark.createDataFrame(rows, "doc_id long, text string"), long_list=long_list).collect()
    roots: dict = {}
    for r in found:
        roots.setdefault(r.root, set()).add(r.doc_id if r.doc_id >= 9000 else r.doc_id // 1000)
    assert all(len(v) == 1 for v in roots.values()) and len(roots) == 63


# --- 9


def slow_counts(text: str | None) -> tuple:
    t = text or ""
    blank = t.translate(str.maketrans("\t\n\x0b\x0c\r", " " * 5))
    words = [w for w in blank.split(" ") if w]
    seen: dict = {}
    for i in range(len(words) - 2):
        seen.setdefault(tuple(words[i : i + 3]), []).append(i)
    again = {i + k for at in seen.values() if len(at) > 1 for i in at for k in range(3)}
    lines = [x for x in t.split("\n") if x.strip(" \t\x0b\x0c\r")]
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(again)


def test_rule_counts(spark, docs, texts, odd):
    want = {d: slow_counts(t) for d, t, _ in texts}
    got = rules.verdicts(docs).collect()
    assert {r.doc_id: tuple(r[c] for c in rules.COUNTS) for r in got} == want
    assert all(r.base_failed == (r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words) and (r.kept <= (not r.base_failed)) for r in got)
    assert 0.7 * sum(not r.base_failed for r in got) < sum(r.kept for r in got)
    some = sorted((tuple(r[c] for c in rules.COUNTS) for r in rules.verdicts(odd).collect()), key=str)
    assert some == sorted((slow_counts(r.text) for r in odd.collect()), key=str)
    assert rules.verdicts(odd.limit(0)).count() == 0 and rules.filtered(odd).columns == odd.columns


def concentrated(x: np.ndarray, rng: np.random.Generator, starts: int) -> tuple[float, np.ndarray, np.ndarray]:
    """Brute force: the smallest determinant over many starts, each concentrated until it settles."""
    floor = np.diag(np.array(rules.FLOORS) ** 2)

    def moments(some):
        cov = np.cov(some.T, bias=True)
        return some.mean(axis=0), cov + np.diag(np.maximum(0, np.diag(floor) - np.diag(cov)))

    best = None
    for k in range(starts):
        if k:
            m, cov = moments(x[rng.choice(len(x), min(len(x), 40), replace=False)])
        else:
            m = np.median(x, axis=0)
            cov = np.diag(np.maximum(1.4826 * np.median(np.abs(x - m), axis=0), rules.FLOORS) ** 2)
        for _ in range(40):
            d2 = np.einsum("ij,jk,ik->i", x - m, np.linalg.pinv(cov), x - m)
            m, cov = moments(x[d2 <= np.percentile(d2, 100 * rules.CORE)])
        det = np.linalg.slogdet(cov)[1]
        if best is None or det < best[0]:
            best = det, m, cov
    return best


def test_robust_estimate(spark):
    """The estimate against brute force, with a fifth of gross outliers that lie together."""
    rng = np.random.default_rng(6)
    x = rng.normal(0, 1, (400, rules.DIMS)) @ rng.normal(0, 1, (rules.DIMS, rules.DIMS)) + 5
    x[:80] = rng.normal(0, 0.2, (80, rules.DIMS)) + 25
    rows = spark.createDataFrame([(i, "en", "s", False, *map(float, v)) for i, v in enumerate(x)], "doc_id long, lang string, source string, base_failed boolean, " + ", ".join(f"{c} double" for c in rules.X))
    p = rules.estimates(rules.grouped(rows)).collect()
    assert len(p) == 1
    det, m, cov = concentrated(x, rng, 60)
    assert p[0]["logdet"] < det + 0.1
    assert np.abs(np.array([p[0][f"m{i}"] for i in range(rules.DIMS)]) - m).max() < 0.3 and np.abs(m - 5).max() < 1


def test_rule_verdicts_against_brute_force(spark, docs, texts):
    """``kept`` of the whole query, from plain counts, plain groups and a plain search."""
    rng = np.random.default_rng(3)
    meta = {r.doc_id: (r.lang, r.source) for r in docs.select("doc_id", "lang", "source").collect()}
    vectors, failed = {}, set()
    for d, t, _ in texts:
        n, chars, symbols, dup, again = slow_counts(t)
        lines = len([x for x in (t or "").split("\n") if x.strip(" \t\x0b\x0c\r")])
        over = [max(0.0, 100 * c / max(1, of) - s) for c, of, s in zip((symbols, dup, again), (chars, lines, n), rules.SLACK)]
        vectors[d] = [np.log(max(1, chars) / max(1, n)), *np.log1p(over), np.log1p(n)]
        if n < 50 or 100 * again > 50 * n:
            failed.add(d)
    pairs: dict = {}
    for d in vectors:
        if d not in failed:
            pairs.setdefault(meta[d], []).append(d)
    groups: dict = {}
    for (lang, source), members in pairs.items():
        pool = sum(len(v) for (other, _), v in pairs.items() if other == lang and len(v) < rules.MIN_ROWS)
        key = (lang, source) if len(members) >= rules.MIN_ROWS else (lang,) if pool >= rules.MIN_ROWS else ()
        groups.setdefault(key, []).extend(members)
    want = dict.fromkeys(failed, False)
    for members in groups.values():
        x = np.array([vectors[d] for d in members])
        _, m, cov = concentrated(x, rng, 30)
        d2 = np.einsum("ij,jk,ik->i", x - m, np.linalg.pinv(cov), x - m)
        df, n = max(1, int((np.diag(cov) > 1.0001 * np.array(rules.FLOORS) ** 2).sum())), len(x)
        scale = max(1.0, np.median(d2) / rules.CHI2_MEDIAN[df - 1]) * max(1.0, (n * n - 1) / (n * max(1, n - df)))
        want.update(zip(members, (d2 / scale <= rules.CHI2_FAR[df - 1]).tolist()))
    got = {r.doc_id: r.kept for r in queries()["op9_rules"](spark, SF).collect()}
    assert got.keys() == want.keys()
    assert sum(got[d] != want[d] for d in want) <= 0.01 * len(want)


def test_planted_outliers_of_each_statistic(spark):
    """Odd in one statistic only: dropped; clean rows stay."""
    rng = np.random.default_rng(8)
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines"]
    rows = [(i, n, int(n * (5 + rng.normal(0, 0.15))), 0, 0, 0, 20) for i, n in enumerate(np.exp(rng.normal(5.6, 0.5, 1000)).astype(int).tolist())]
    planted = [(300, 3000, 0, 0, 0, 20), (300, 1500, 300, 0, 0, 20), (300, 1500, 0, 10, 0, 20), (300, 1500, 0, 0, 120, 20), (20_000, 100_000, 0, 0, 0, 20)]
    rows += [(1000 + i, *x) for i, x in enumerate(planted)]
    counted = spark.createDataFrame(rows, "doc_id long, " + ", ".join(f"{c} long" for c in names))
    counted = counted.select("*", F.lit("en").alias("lang"), F.lit("s").alias("source"), F.lit(False).alias("base_failed"), *[v.alias(c) for v, c in zip(rules.vector(), rules.X)])
    grouped = rules.materialise(rules.grouped(counted), "t")
    judged = rules._with_distance(grouped, rules.estimates(grouped)).where(F.col("d2") / F.col("scale") > rules.CUTOFF)
    gone = {r.doc_id for r in judged.collect()}
    assert {d for d in gone if d >= 1000} == set(range(1000, 1005)) and len(gone) <= 15


def test_groups_do_not_depend_on_the_table(spark):
    """A group of enough rows keeps its own estimate however many other rows there are."""
    rows = spark.range(500_000).selectExpr("id doc_id", "'en' lang", "if(id < 110, 'small', 'large') source", "false base_failed", *[f"0.0D {c}" for c in rules.X])
    got = {r.g: r.n for r in rules.grouped(rows).groupBy("g").agg(F.count("*").alias("n")).collect()}
    assert sorted(got.values()) == [110, 499_890] and all(g.startswith("p") for g in got)


# --- 10


def piece_lists(encoder, some):
    flat, ends = encoder(pa.array(some))
    return [flat[a:b].tolist() for a, b in zip(ends[:-1], ends[1:])]


ODD_TEXTS = ["", "a", "  a  b ", "漢字 😀\n\t x", " " * 600, "\n" * 100, "$#" * 300, "▁x ▁▁y", "\na\n\n b \n", "\x02a \x02 b", "a\x02b\nc", "week> abc###.,% É!! x.y 'tis don't", "\n", " \n", "a ", " a", "▁", "tab\there", "k>k.>k", "xyz'##\n##abc"]


def test_pieces_are_the_librarys(texts):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    encoder = pieces.Encoder(PIECES)
    decoder = pieces.Decoder(encoder.v)
    some = [t for _, t, _ in texts[:120]] + ODD_TEXTS
    got = piece_lists(encoder, some)
    assert got == [sp.encode(t) for t in some]
    assert [decoder(np.array(g, np.int32)).decode() for g, t in zip(got, some) if "▁" not in t] == [t for t in some if "▁" not in t]
    assert piece_lists(encoder, pa.array(some).slice(100, 30)) == got[100:130] and piece_lists(encoder, ["a b", None]) == [sp.encode("a b"), []]


def test_pieces_are_alike_when_the_cache_is_small(texts, monkeypatch):
    some = [t for _, t, _ in texts[:40]]
    want = piece_lists(pieces.Encoder(PIECES), some)
    monkeypatch.setattr(pieces, "CACHED_BYTES", 20_000)
    encoder = pieces.Encoder(PIECES)
    assert [x for t in some for x in piece_lists(encoder, [t])] == want


@pytest.mark.parametrize("step", [32, 50, 256])
def test_giant_words(step):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    encoder = pieces.Encoder(PIECES, step=step)
    rng = np.random.default_rng(8)
    some = ["ab" * 50, "the" * 200 + "éè" * 60, "abcdefghijklmnopqrstuvwxyz" * 30 + "漢" * 50, "a" * 700, "".join(rng.choice(list("etaoinshr"), 900)), "x" * (step * 2), "=" * 300, "-" * 1000 + "=" * 777]
    assert piece_lists(encoder, some) == [sp.encode(t) for t in some]


def test_a_million_unbroken_characters():
    import time

    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    encoder = pieces.Encoder(PIECES)
    rng = np.random.default_rng(9)
    some = ["-" * 1_000_000, "".join(rng.choice(list("etaoinshrdlu"), 300_000))]
    began = time.time()
    got = piece_lists(encoder, some)
    assert time.time() - began < 60
    assert got == [sp.encode(t) for t in some]


def test_long_texts_over_many_tasks(spark, texts, monkeypatch):
    """Chunks as rows, their matrices combined, each backtraced from its two states."""
    import sentencepiece

    monkeypatch.setattr(pieces, "GIANT", 700)
    monkeypatch.setattr(pieces, "SPAN", 300)
    sp = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    rng = np.random.default_rng(10)
    some = [t for _, t, _ in texts[:60]] + ODD_TEXTS + ["word " * 2000, "=" * 3000, "".join(rng.choice(list("etaoinshr "), 4000)), "abc\n" * 500, " " * 1500, "漢字" * 700, "".join(rng.choice(list("etaoin"), 2500)), "\x02\x02 a" * 300, None]
    docs = spark.createDataFrame(list(enumerate(some)), "doc_id long, text string").withColumn("ids", F.lit("clash"))
    got = {r.doc_id: r for r in pieces.encoded(docs, PIECES).collect()}
    assert {d: list(r.ids) for d, r in got.items()} == {d: sp.encode(t) if t else [] for d, t in enumerate(some)}
    assert all(r.exact == ("▁" not in (some[d] or "")) and r.n_pieces == len(r.ids) for d, r in got.items())


def test_max_plus_products():
    rng = np.random.default_rng(9)
    sizes = [1, *rng.integers(1, 5, 11), 1]
    m = [rng.normal(0, 1, (a, b)).astype(np.float32) for a, b in zip(sizes, sizes[1:])]
    scanner = pieces.Scanner(None)
    best = max((sum(x[p[k], p[k + 1]] for k, x in enumerate(m)), p) for p in np.ndindex(*sizes))
    assert scanner.total(m)[0, 0] == pytest.approx(best[0], abs=1e-4)
    assert scanner.boundary_states(m) == list(best[1])
    paths = [np.where(x > 0.3, np.float32(0), np.float32(-np.inf)) for x in m]
    assert scanner.total(paths)[0, 0] == (0 if any(all(x[p[k], p[k + 1]] == 0 for k, x in enumerate(paths)) for p in np.ndindex(*sizes)) else -np.inf)


def test_pieces_edges(spark, odd):
    got = pieces.encoded(odd, PIECES, ["doc_id"]).collect()
    assert len(got) == odd.count() and all(r.exact for r in got) and all(len(r.ids) == r.n_pieces for r in got)
    assert pieces.encoded(odd.limit(0), PIECES).count() == 0


# --- pipeline


def test_pipeline(spark, odd):
    import corpus_pipeline as p

    found = p.run(spark, SF)
    assert found.count() > 0 and found.where("not exact").count() == 0
    docs, before = spark.read.parquet(f"{SF}/documents.parquet"), None
    for name, stage in p.STAGES[:-1]:
        docs = p.materialise(stage(spark, docs, SF), "t")
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        if name == "near_dedup":
            first, near = near_pairs([(r.doc_id, r.text) for r in before.collect()])
            assert {r.doc_id for r in docs.collect()} == set(first.values()) - {b for _, b in near}
        before = docs
    assert found.groupBy("doc_id").count().exceptAll(docs.groupBy("doc_id").count()).count() == 0
    for name, stage in p.STAGES:
        assert stage(spark, odd.limit(0), SF).count() == 0
        names = "bucket size g src fp score lang_pred spans ids exact n_pieces row_key kept id key print node root n_rows n d2 step distance target rkey epochs last __text __copy __id __key".split()
        clashing = odd.withColumns({c: F.lit(f"own {c}") for c in names})
        found = stage(spark, clashing, SF)
        found.collect()
        own = [c for c in names if name != "encode_pieces" or c not in ("ids", "exact", "n_pieces")]
        assert found.where(F.greatest(*[(F.col(c) != f"own {c}").cast("int") for c in own]) > 0).count() == 0


def test_manifest_of_queries():
    assert [n for n in queries() if n.startswith("op")] == ["op1_langid", "op2_quality", "op3_tokenbin", "op4_warc", "op5_mixing", "op6_chat", "op7_media", "op8_simhash", "op9_rules", "op10_pieces"]
    assert json.dumps(sorted(oracle_sql()))


def test_colour_picture_without_restarts():
    """Two coded units of a sampled colour picture in one run of bits: constant blocks, predicted from one another."""
    dc, ac = (media.canonical(t) for t in media.own_tables())
    levels = {0: [10, -20, 30, 40, 50, 60, 70, -80], 1: [5, 7], 2: [-9, 0]}
    last, bits, at = {0: 0, 1: 0, 2: 0}, "", {0: 0, 1: 0, 2: 0}
    for _ in range(2):
        for part in (0, 0, 0, 0, 1, 2):
            d = levels[part][at[part]] - last[part]
            last[part], at[part] = levels[part][at[part]], at[part] + 1
            n = abs(d).bit_length()
            code, size = dc[n]
            bits += f"{code:0{size}b}" + (f"{d if d > 0 else d + (1 << n) - 1:0{n}b}" if n else "") + f"{ac[0][0]:0{ac[0][1]}b}"
    bits += "1" * (-len(bits) % 8)
    scan = bytes(int(bits[i : i + 8], 2) for i in range(0, len(bits), 8)).replace(b"\xff", b"\xff\x00")
    seg, lengths = media._segment, media.own_tables()
    head = b"\xff\xd8" + seg(0xDB, bytes([0]) + bytes([2]) + bytes([1]) * 63) + seg(0xC4, media._dht(0, lengths[0]) + media._dht(0x10, lengths[1]))
    frame = seg(0xC0, struct.pack(">BHHB", 8, 16, 32, 3) + bytes([1, 0x22, 0, 2, 0x11, 0, 3, 0x11, 0]))
    picture = media.parse_picture(head + frame + seg(0xDA, bytes([3, 1, 0, 2, 0, 3, 0, 0, 63, 0])) + scan + b"\xff\xd9")
    planes = media.Decoder().coefficients([picture])[0]
    assert [p[:, 0].tolist() for p in planes] == list(levels.values()) and picture.grid == (2, 1)
    assert media.samples(planes, picture, 1)[0].tolist() == np.full((8, 8), 129).tolist()
