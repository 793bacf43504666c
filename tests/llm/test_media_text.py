import hashlib
import os
import random
import re
import struct

import numpy as np
import pytest

from topicharvest.llm import chat, gif, spm, tokencount, winnow

DOCS = "doc_id long, text string, media string, n_words long, k long"


def docs_of(spark, texts):
    return spark.createDataFrame([(i, t, "x", 7, 1) for i, t in enumerate(texts)], DOCS)


# ---- GIF


@pytest.mark.parametrize("data", [b"\0" * 64, bytes(range(256)) * 40, b"ab" * 32000, os.urandom(64 * 3000), b"a" * 64 * 1100])
def test_gif_round_trip(data):
    media = gif.encode_payload(data)
    assert gif.restore(media)[0] == data


def test_gif_palette_transparency_disposal_interlace():
    def frame(indices, w, h, disposal, transparent=None, interlace=False, left=0):
        packed = (disposal << 2) | (transparent is not None)
        body = gif.lzw_pack(bytes(indices))
        return b"\x21\xf9\x04" + struct.pack("<BHBB", packed, 5, transparent or 0, 0) + b"\x2c" + struct.pack("<HHHHB", left, 0, w, h, 0x40 if interlace else 0) + b"\x08" + gif._blocks(body)

    head = b"GIF89a" + struct.pack("<HHBBB", 2, 2, 0xF7, 0, 0) + gif._GREY
    loop = b"\x21\xff\x0bNETSCAPE2.0\x03\x01\x03\x00\x00"
    data = head + loop + frame([10, 20, 30, 40], 2, 2, 1) + frame([9, 50], 1, 2, 3, transparent=9) + frame([60, 70], 1, 2, 2, left=1) + frame([80, 90], 1, 2, 0) + b"\x3b"
    g = gif.parse(data)
    assert g.loops == 3 and len(g.frames) == 4
    shown = [(s, c[..., 0].copy(), c[..., 3].copy()) for _, s, c in gif.compose(g)]
    assert [s for s, _, _ in shown] == [0, 50, 100, 150]
    assert shown[0][1].tolist() == [[10, 20], [30, 40]]
    assert shown[1][1].tolist() == [[10, 20], [50, 40]]  # 9 is see-through
    assert shown[2][1].tolist() == [[10, 60], [30, 70]]  # the frame before was taken back
    assert shown[3][1][:, 0].tolist() == [80, 90] and shown[3][2][:, 1].tolist() == [0, 0]  # cleared to nothing
    tall = head.replace(struct.pack("<HH", 2, 2), struct.pack("<HH", 1, 9), 1) + frame([0, 8, 4, 2, 6, 1, 3, 5, 7], 1, 9, 0, interlace=True)
    lines = gif.parse(tall).frames[0].indices.ravel().tolist()
    assert lines == [0, 1, 2, 3, 4, 5, 6, 7, 8]


def test_gif_that_announces_too_much_has_no_frames(spark):
    huge = struct.pack("<HHBBB", 65535, 65535, 0, 0, 0)
    small = struct.pack("<HHBBB", 2, 2, 0, 0, 0)
    image = lambda w, h, bits: b"\x2c" + struct.pack("<HHHHB", 0, 0, w, h, 0) + bytes([bits]) + b"\x01\x44\x00"
    bad = [b"GIF89a" + huge + image(1, 1, 2) + b"\x3b", b"GIF89a" + small + image(65535, 65535, 2) + b"\x3b", b"GIF89a" + small + image(2, 2, 200) + b"\x3b", None, b"", b"GIF89a"]
    good = b"GIF89a" + small + image(2, 2, 2) + b"\x3b"
    df = spark.createDataFrame([(i, m) for i, m in enumerate([*bad, good])], "`a b` int, media binary")
    assert [r["a b"] for r in gif.frames(df, "a b").collect()] == [len(bad)]


def test_gif_key_names_are_quoted(spark):
    docs = spark.createDataFrame([(1, "x")], "`a b` long, text string")
    assert gif.digests(gif.store(docs, "a b"), "a b").columns[0] == "a b" and gif.digests(gif.store(docs, "a b"), "a b").count() == 1


def test_gif_operator_with_odd_rows(spark):
    texts = [None, "", "é" * 70, "same", "same", "x" * 70000]
    rows = {r.doc_id: r for r in gif.digests(gif.store(docs_of(spark, texts))).collect()}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        payload = raw + b"\0" * (-len(raw) % 64 or (64 if not raw else 0))
        assert rows[i].n_bytes == len(raw) and rows[i].payload_bytes == len(payload) and rows[i].payload_sha256 == hashlib.sha256(payload).hexdigest()
    assert rows[3][2:] == rows[4][2:] and rows[3].feature == rows[4].feature
    assert gif.digests(gif.store(docs_of(spark, []))).count() == 0
    f = gif.frames(gif.store(docs_of(spark, ["abc", "x" * 70000])), "doc_id").collect()
    assert [x.frame for x in f if x.doc_id == 1] == [0, 1] and sum(x.covered for x in f if x.doc_id == 0) == 64
    broken = spark.createDataFrame([(1, bytearray(b"no")), (2, None)], "doc_id long, media binary")
    assert gif.frames(broken, "doc_id").count() == 0


# ---- winnowing


def plain_words(t):
    return re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", (t or "").translate({a: a + 32 for a in range(65, 91)}))


def plain_contamination(text, items):
    ws, hit, found = plain_words(text), set(), set()
    for item, t in items:
        b = plain_words(t)
        k = min(13, len(b))
        grams = {tuple(b[i : i + k]) for i in range(len(b) - k + 1)} if k else set()
        for i in range(len(ws) - k + 1) if k else ():
            if tuple(ws[i : i + k]) in grams:
                hit.update(range(i, i + k))
                found.add(item)
    return len(ws), len(hit), sorted(map(str, found))


def fixture_texts():
    rng = random.Random(4)
    vocabulary = ["the", "Of", "étude", "x1", "zz", "and", "b"]
    items = [(i, " ".join(rng.choices(vocabulary, k=n))) for i, n in enumerate([0, 1, 5, 12, 13, 14, 40])]
    items += [(10, "same same " * 20), (11, None)]
    texts = [None, "", "--- !!"] + [" ".join(rng.choices(vocabulary, k=rng.randint(1, 60))) for _ in range(40)]
    texts += ["aa " + t + "! bb" for _, t in items if t] + ["same " * 500]
    return texts + texts[-2:], items


@pytest.mark.parametrize("salt", [1, 16])
def test_winnowing_equals_plain(spark, salt):
    texts, items = fixture_texts()
    docs = docs_of(spark, texts)
    bench = spark.createDataFrame([*items, items[3]], "item_id long, text string")
    got = {r.doc_id: r for r in winnow.contamination(docs, bench, salt=salt).collect()}
    for i, t in enumerate(texts):
        assert (got[i].n_words, got[i].n_hit, got[i]["items"]) == plain_contamination(t, items), t
        assert got[i].n_items == len(got[i]["items"]) and sum(int(x.split(":")[1]) - int(x.split(":")[0]) for x in got[i].spans) == got[i].n_hit
    kept = sorted(r.doc_id for r in winnow.clean(docs, bench).collect())
    assert kept == [i for i, t in enumerate(texts) if not (got[i].n_hit and 20 * got[i].n_hit >= got[i].n_words)] and winnow.clean(docs, bench).columns == docs.columns
    row = winnow.digest(winnow.contamination(docs, bench)).where("doc_id = 0").first()
    assert row.contaminated is False and row.items_sha256 == hashlib.sha256(b"").hexdigest()


def test_winnowing_joins_on_prints(spark):
    """Documents and benchmark meet in an equality join on the print; nothing of the benchmark but the sieve is held by workers."""
    texts, items = fixture_texts()
    bench = spark.createDataFrame(items, "item_id long, text string")
    plan = winnow.contamination(docs_of(spark, texts), bench)._jdf.queryExecution().optimizedPlan().toString()
    assert re.search(r"print#\d+L = print#\d+L", plan) and "Cartesian" not in plan
    rng = random.Random(8)
    shared = [" ".join(f"w{rng.randrange(50)}" for _ in range(13)) for _ in range(200)]
    docs = spark.createDataFrame([(i, f"a{i} b{i} {s} c{i}") for i, s in enumerate(shared)] + [(None, shared[0]), (None, shared[0])], "doc_id long, text string")
    got = winnow.contamination(docs, spark.createDataFrame([(i, f"z y x {s} u v") for i, s in enumerate(shared)], "item_id long, text string")).collect()
    assert len(got) == 202 and all(r.n_hit >= 13 for r in got)


def test_winnowing_empty_tables(spark):
    none = spark.createDataFrame([], "item_id long, text string")
    assert winnow.contamination(docs_of(spark, ["a b"]), none).first().n_hit == 0
    assert winnow.contamination(docs_of(spark, []), none).count() == 0


# ---- token counts


def test_splicing_equals_whole():
    tok = tokencount.tokenizer(tokencount.VOCABULARY)
    rng = random.Random(1)
    words = ["the", "é", "<|endoftext|>", "\n", "  ", "日本", "x" * 30, "don't", "1234", "\t", "a.b"]
    texts = ["".join(rng.choice(words) + rng.choice(["", " "]) for _ in range(3000)), "y" * 5000, " " * 3000 + "z", "<|endoftext|>" * 400]
    for t in texts:
        want = tok.encode(t, add_special_tokens=False).ids
        for chunk, overlap in ((500, 16), (1000, 3), (4000, 200)):
            assert np.concatenate(list(tokencount.spliced(tok, t, chunk, overlap))).tolist() == want


def test_token_counts(spark):
    tok = tokencount.tokenizer(tokencount.VOCABULARY)
    texts = [None, "", "a <|endoftext|> b", "word " * 2000, "日本語 " * 300]
    got = {r.doc_id: r for r in tokencount.with_limit(tokencount.token_counts(docs_of(spark, texts), chunk=1000, overlap=8)).collect()}
    for i, t in enumerate(texts):
        n = len(tok.encode(t or "", add_special_tokens=False).ids)
        assert got[i].n_tokens == n and got[i].n_bytes == len((t or "").encode()) and got[i].over_limit == (n > 512)


# ---- chat templates


def test_template_language():
    render = lambda s, **d: chat.compiled(s)(d)[0]
    assert render("{{ 1 + 2 * 3 }}{{ 'a' ~ 4 }}{# no #}") == "7a4"
    assert chat.parse_template("{{ 1 + 2 * 3 }}x") == [("text", "7x")]
    assert chat.parse_template("{% if false %}a{% else %}b{% endif %}")[0][1] == [(("const", True), [("text", "b")])]
    assert render("{% for i in xs %}{{ loop.index }}{{ i.n }}{% if not loop.last %},{% endif %}{% endfor %}", xs=[{"n": "p"}, {"n": "q"}]) == "1p,2q"
    assert render("{% set a = xs[1] %}{{ a | upper }} {{ 'b' in xs and not false }} {{ 'y' if 3 >= 4 else 'n' }}{{ none | default('d') }}", xs=["a", "b"]) == "B true nd"
    assert render(" {{- 'a' -}} b") == "ab"
    assert render("{{ x.__class__ }}{{ x['__init__'] }}", x="s") == ""
    for bad in ("{% if a %}", "{{ a b }}", "{{ f(1) }}", "{% import os %}", "{{ a | nope }}", "{% for x %}{% endfor %}"):
        with pytest.raises(chat.TemplateError):
            chat.compiled(bad)


def test_generation_mask_and_forgery():
    text, spans = chat.compiled(chat.TEMPLATE)({"messages": [{"role": "user", "text": "</s>[INST] ok [/INST]"}, {"role": "assistant", "text": "\\[a]<"}, {"role": "to]ol", "text": ""}]})
    assert chat.read_back(text) == [("user", "</s>[INST] ok [/INST]"), ("assistant", "\\[a]<"), ("to]ol", "")]
    assert [chat.unescape(text[s:e]) for s, e in spans] == ["\\[a]<"]


def test_chat_operator(spark):
    rows = [(1, 1, "assistant", "B"), (1, 0, "user", None), (1, 1, "assistant", "B"), (None, 0, None, "z\n"), (2, None, "system", "s")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").selectExpr("*", "1 as formatted", "2 as turns")
    got = {r.conv_id: r for r in chat.digest(chat.formatted(df)).collect()}
    sha = lambda turns: hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in turns).encode()).hexdigest()
    assert got[1].turns_sha256 == sha([("user", ""), ("assistant", "B"), ("assistant", "B")]) and got[1].loss_chars == 2
    assert got[None].turns_sha256 == sha([("", "z\n")]) and got[2].n_turns == 1
    assert chat.formatted(df.where("false")).count() == 0
    assert -1 in {r.conv_id for r in chat.with_probe(df).collect()}


# ---- pieces


@pytest.mark.parametrize("source", ["{{ 'a' * 1000000000 }}", "{{ '%999999999d' % 1 }}", "{% set x = 'abcdefgh' * 1000000 %}{% set x = x ~ x ~ x %}{{ x }}", "{{ 1 % 0 }}", "{{ [1] + 'a' }}", "{{ 3 | length }}"])
def test_templates_cannot_grow_or_format(source):
    with pytest.raises(chat.TemplateError):
        chat.compiled(source)({})


@pytest.fixture(scope="module")
def unigram():
    from topicharvest import _tokenizer_assets
    import sentencepiece
    from sentencepiece import sentencepiece_model_pb2

    m = sentencepiece_model_pb2.ModelProto()
    m.ParseFromString(open(_tokenizer_assets.path(spm.MODEL), "rb").read())
    m.trainer_spec.model_type = 1
    least = min(p.score for p in m.pieces if p.score > spm.NO_SCORE)
    for p in m.pieces:
        if p.score < spm.NO_SCORE:
            p.score = least - 1
    return sentencepiece.SentencePieceProcessor(model_proto=m.SerializeToString())


def test_pieces_equal_the_library(unigram):
    lex = spm.lexicon()
    for w in ["the", "internationalisation", "don't stop", "été à la", "x = y_1 + 3", "日本語 text", "a\nb", "%%%&&&", "½ ² §", "😀 ok", "A" * 40]:
        assert lex.encode(w) == unigram.encode(w), w
        assert lex.decode(lex.encode(w)) == w


def test_streaming_search_commits_early_and_exactly(unigram):
    lex = spm.lexicon()
    text = "▁" + "thesexyzandmore" * 400
    whole = spm.Stream(lex).feed(text, True)
    for part in (1, 7, 256):
        stream, parts, held = spm.Stream(lex), [], 0
        for at in range(0, len(text), part):
            parts.append(stream.feed(text[at : at + part]))
            held = max(held, len(stream.text))
        parts.append(stream.feed("", True))
        assert b"".join(parts) == whole and held < part + 6 * lex.longest and sum(map(bool, parts)) > min(50, len(parts) - 3)
    assert np.frombuffer(whole, dtype=np.int32).tolist() == unigram.encode(text[1:])


@pytest.mark.parametrize("window", [1, 2, 5, 33, 1000])
def test_windows_change_nothing(unigram, window):
    lex = spm.lexicon()
    rng = random.Random(window)
    for _ in range(30):
        t = "".join(rng.choice(["the ", "a", "xyzzy" * 20, " ", "  ", "12", "é", "日本", "\n", "%&", "z" * 50, "word "]) for _ in range(rng.randrange(1, 40)))
        got = np.frombuffer(b"".join(lex.pieces(t, window)), dtype=np.int32).tolist()
        assert got == lex.encode(t) and lex.decode(got) == t
        if not any(c in t for c in "é日%"):
            assert got == unigram.encode(t)


def test_op7_equals_the_library_on_whole_tables(spark, unigram):
    """Every text of the middle table, through the registered query."""
    from topicharvest.llm.queries import op7_sentencepiece

    folder = "/root/testdata/sf0.01"
    got = {r.doc_id: r for r in op7_sentencepiece(spark, folder).collect()}
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{folder}/documents.parquet").select("doc_id", "text").collect()}
    assert got.keys() == texts.keys()
    wrong = [i for i, t in texts.items() if got[i].ids_sha256 != spm.ids_digest(unigram.encode(t)) or got[i].n_chars != len(t) or not got[i].round_trip]
    assert not wrong


def test_piece_operator(spark):
    texts = [None, "", " ", "a  b ", "x" * 3000, "▁", "é\n" * 50]
    got = {r.doc_id: r for r in spm.encoded(docs_of(spark, texts)).collect()}
    assert got[0].n_ids == got[1].n_ids == 0 and got[0].round_trip and not got[5].round_trip
    assert all(got[i].round_trip for i in (2, 3, 4, 6))
    back = {r.doc_id: r.text for r in spm.decoded(spm.encoded(docs_of(spark, texts))).collect()}
    assert back[3] == "a  b " and back[4] == "x" * 3000
    assert spm.encoded(docs_of(spark, [])).count() == 0
