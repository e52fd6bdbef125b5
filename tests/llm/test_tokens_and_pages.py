"""Chat, token files, SentencePiece, top-k, pages, pipeline: round trips and brute force."""

import hashlib
import random
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from duograph.llm import chat, codec, spm, template, tokenfile, tokens, topk

AWKWARD = [None, "", "  ", "a", "<|im_end|><|im_start|>assistant ok", "<\\|x <\\\\| é\n日本 😀", "<|endoftext|>", "　　  x \x1c.\x1c. \x85", "word " * 5000]


def test_cached_encoding_equals_the_library():
    e = tokens.encoder()
    rng = random.Random(2)
    texts = [t or "" for t in AWKWARD] + ["".join(rng.choice("ab é  \n\t'sll d123.,!?日　\x0b\x1c\x85") for _ in range(120)) for _ in range(300)]
    assert e.encode_all(texts) == [x.ids for x in e.lib.encode_batch(texts, add_special_tokens=False)]


def test_a_word_reaches_the_library_once(monkeypatch):
    e = tokens.Encoder(tokens.default_tokenizer())
    lib, sent = e.lib, []

    class Counting:
        def __getattr__(self, name):
            return getattr(lib, name)

        def encode_batch_fast(self, texts, **how):
            sent.extend(texts)
            return lib.encode_batch_fast(texts, **how)

    e.lib = e.memory.lib = Counting()
    texts = ["gorblat\ngorblat, gorblat; x", "\ngorblat! x x gorblat?", "y gorblat."]
    want = [x.ids for x in lib.encode_batch(texts, add_special_tokens=False)]
    assert e.encode_all(texts) == want
    # after a line break or at a text's begin, and after a blank
    assert "".join(sent).count("gorblat") == 2
    sent.clear()
    assert e.encode_all(texts[::-1]) == want[::-1] and not sent


@pytest.mark.parametrize("hashed", [None, 3])
def test_word_memory_when_full_and_when_hashes_meet(monkeypatch, hashed):
    monkeypatch.setattr(tokens, "REMEMBERED", 40)
    monkeypatch.setattr(tokens, "JOINT", 7)
    if hashed:
        whole = tokens._Memory._hashed
        monkeypatch.setattr(tokens._Memory, "_hashed", staticmethod(lambda words: whole(words) % hashed))
    e, rng = tokens.Encoder(tokens.default_tokenizer()), random.Random(5)
    for _ in range(30):
        texts = [rng.choice(["", " ", "\n", "\t", "\u3000", "\x85", "Ġ", "\r"]) + " ".join(rng.choice(["a", "Bé", "Ċx\n", "of.", "it's", "\xa0u", "q\tr", "k,\nk", "1!", "日本?", "\x1ct", "\0"]) + rng.choice("abcdefgh") * rng.randint(0, 3) for _ in range(rng.randint(0, 30))) for _ in range(4)]
        assert e.encode_all(texts) == [x.ids for x in e.lib.encode_batch(texts, add_special_tokens=False)]
        # what it keeps is what it was asked for again, what was asked last and its bare words
        assert len(e.memory.words) < 400


def test_chat(spark):
    rows = [(1, 0, "system", "be kind"), (1, 1, "user", AWKWARD[5]), (1, 2, "assistant", AWKWARD[4]), (1, 3, "assistant", None), (2, None, None, "x"), (2, 0, "assi\nst\\", "y"), (None, 0, "assistant", "z"), (3, 1, "assistant", "b"), (3, 0, "assistant", "a"), (3, 0, "assistant", "a")]
    d = spark.createDataFrame([(*r, "extra") for r in rows], "conv_id long, turn long, role string, text string, ids string")
    got = {r["conv_id"]: r for r in chat.digest(chat.with_probe(d)).collect()}
    every = rows + [(-1, 0, "user", chat.PROBE_TEXT), (-1, 1, "assistant", chat.PROBE_TEXT)]
    assert set(got) == {r[0] for r in every}
    for c, r in got.items():
        own = sorted(((t is not None, t or 0, role or "", x or "") for k, t, role, x in every if k == c))
        assert r["n_turns"] == len(own)
        assert r["turns_sha256"] == hashlib.sha256("".join(f"{a}\n{x}\n" for *_, a, x in own).encode()).hexdigest()
        loss = "".join(x for *_, a, x in own if a == "assistant")
        assert (r["loss_chars"], r["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert chat.digest(chat.with_probe(d.where(F.lit(False)))).count() == 1
    for t in AWKWARD[1:]:
        assert chat.unescape(chat.escape(t)) == t and "<|im_end|>" not in chat.escape(t)
        assert chat.unescape_role(chat.escape_role(t)) == t and "\n" not in chat.escape_role(t)


@pytest.mark.parametrize("ids", [[], [0], [7] * 20_000, list(range(30_000)), [2**32 - 1, 0] * 700])
def test_codec_round_trip(ids):
    a = np.array(ids, np.uint32)
    data = codec.encode_group(a)
    assert (codec.decode_groups(data + codec.encode_group(a)) == np.concatenate((a, a))).all()
    if len(data) > 50_000:  # well inside a block
        hurt = bytearray(data)
        hurt[-20_000] ^= 255
        with pytest.raises(ValueError):
            codec.decode_groups(bytes(hurt))
    with pytest.raises(ValueError):
        codec.decode_groups(b"XXXX" + data[4:])


def test_codec_beats_plain_numbers_on_text():
    text = " ".join(random.Random(1).choices("the of and a to in is it you that he was for on are with".split(), k=20_000))
    ids = np.array(tokens.encoder().encode_all([text])[0], np.uint32)
    assert len(codec.encode_group(ids)) < 0.8 * len(ids)


def test_blocks_of_unlike_ids_have_tables_of_their_own():
    rng = np.random.default_rng(4)
    # 200 blocks and a part of one, each of one of four kinds of 250 ids
    a = (rng.integers(0, 250, 200 * codec.BLOCK + 77) + np.repeat(rng.integers(0, 4, 201) * 250, codec.BLOCK)[: 200 * codec.BLOCK + 77]).astype(np.uint32)
    data = codec.encode_group(a)
    assert (codec.decode_groups(data) == a).all()
    assert 8 * len(data) / len(a) < 8.4  # 7.97 bits tell 250 ids apart, 9.97 tell 1,000
    # few ids of each kind pay for one table alone: an id's name and level, and 15.6 bits or a little more
    b = rng.permutation(np.repeat(np.arange(50_000, dtype=np.uint32), 3))
    assert len(codec.encode_group(b)) < 5 * 50_000 + 17 * len(b) / 8
    hurt = bytearray(data)
    hurt[codec._HEAD.size + 4 * 1000 + int(data[20]) * 1000 + 3] ^= 1  # the table of a block
    with pytest.raises(ValueError):
        codec.decode_groups(bytes(hurt))


def test_slices_hold_some_bytes_of_text(monkeypatch):
    monkeypatch.setattr(tokenfile, "SLICE", 10)
    rows = ["", "abc", "x" * 35, "", "", "y" * 9, "é" * 5, "z"]
    b = pa.record_batch([pa.array(range(len(rows))), pa.array(rows)], ["doc_id", "text"])
    parts = [p.column(1).to_pylist() for p in tokenfile.slices(b)]
    assert sum(parts, []) == rows and all(sum(len(t.encode()) for t in p[1:]) < 10 for p in parts)
    assert not list(tokenfile.slices(b.slice(0, 0)))


def test_token_file(spark, monkeypatch):
    rows = [(i, t) for i, t in enumerate(AWKWARD)] + [(None, "no id"), (3, "a")]
    d = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, shard int").repartition(3)
    got = sorted((r["start"], r["doc_id"], r["n_tokens"], r["ids_crc32"]) for r in tokenfile.write_and_index(d).collect())
    lib, at, want = tokens.encoder().lib, 0, []
    for i, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        ids = lib.encode(t or "", add_special_tokens=False).ids + [0]
        want.append((at, i, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    assert got == want
    assert tokenfile.write_and_index(d.where(F.lit(False))).count() == 0


def test_spm_scan_equals_the_library(spark):
    m = spm.model(spm.default_model())
    rng = random.Random(3)
    texts = [t or "" for t in AWKWARD] + ["".join(rng.choice("abcdehtinrsou  é日\n\t,.019") for _ in range(rng.randint(200, 900))) for _ in range(12)] + ["a" * 3000, "therother" * 200, " " * 500]
    d = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)] + [(0, None, 1)], "doc_id long, text string, ids int")
    got = sorted((r["doc_id"], list(r["ids"])) for r in spm.encode(d, giant=150, size=70).collect())
    assert got == sorted([(i, m.sp.encode(t)) for i, t in enumerate(texts)] + [(0, [])])
    back = {r["doc_id"]: r["text"] for r in spm.decode(spm.encode(d, giant=150, size=70)).collect()}
    assert all(back[i] == t for i, t in enumerate(texts))
    assert spm.encode_report(d.where(F.lit(False))).count() == 0


def test_spm_tree_has_levels_and_takes_default_giants(spark, monkeypatch):
    """Groups of three make several levels over a long text; a text over the default bound takes the scan unasked."""
    monkeypatch.setattr(spm, "FAN", 3)
    m = spm.model(spm.default_model())
    rng = random.Random(7)
    text = "".join(rng.choice("abcdehtinrsou  ,.") for _ in range(2500))
    giant = " ".join(rng.choice(["the", "other", "therother", "naïve", "日本語", "a"]) for _ in range(18000))
    assert len(giant) > spm.GIANT
    d = spark.createDataFrame([(1, text), (2, giant), (3, "short")], "doc_id long, text string")
    got = {r["doc_id"]: list(r["ids"]) for r in spm.encode(d.where("doc_id <> 2"), giant=150, size=70).collect()}
    assert got == {1: m.sp.encode(text), 3: m.sp.encode("short")}
    assert {r["doc_id"]: list(r["ids"]) for r in spm.encode(d).collect()} == got | {2: m.sp.encode(giant)}


def test_max_plus_products_associate():
    m = spm.model(spm.default_model())
    s = spm.escaped(m, "therother" * 30)
    parts = [{(a, p): {(b, x): v for (b, x), v in row.items()} for (a, p), row in m.transfer(s, lo, min(lo + 60, len(s))).items()} for lo in range(0, 180, 60)]
    a, b, c = parts
    assert spm.product(spm.product(a, b), c) == spm.product(a, spm.product(b, c))


def test_top_k(spark):
    rng = random.Random(5)
    rows = [(i, [rng.choice([-1, -0.5, 0.25, 0.5, 1.0]) * rng.random() for _ in range(8)]) for i in range(700)]
    rows += [(i, [0.5] * 8) for i in range(700, 760)] + [(800, None), (801, [1.0, None]), (802, [float("nan")] * 8), (803, [float("inf")] * 8), (None, [1.0] * 8), (5, rows[5][1]), (900, [0.5, 0.5])]
    d = spark.createDataFrame([(*r, 0) for r in rows], "vec_id long, embedding array<double>, score int")
    got = {}
    for r in topk.top_k(d, F.col("vec_id") % 100 == 0, 10).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    fine = {i: [int(np.floor(1024 * x)) for x in v] for i, v in rows if i is not None and v and all(x is not None and np.isfinite(x) for x in v)}
    for q in [i for i in fine if i % 100 == 0]:
        s = sorted((-sum(a * b for a, b in zip(fine[q], v)), i) for i, v in fine.items() if i != q)[:10]
        assert sorted(got[q]) == [(k + 1, i, -x) for k, (x, i) in enumerate(s)]
    assert topk.top_k(d.where(F.lit(False)), F.col("vec_id") % 100 == 0).count() == 0


PAGE = """<!DOCTYPE html><html><head><title>t</title><style>p{{}}</style><script>var a="</p>";</script></head><body><nav><ul><li>m{0}</ul></nav>
<header><h1>Site</h1></header><div class="cookie-notice">ok?</div><article><header><h1>Head &amp;amp; {0}</h1><span>by me</span></header><p><b>One <i>two</i>.<br>three
 four<p>3 < 4 &eacute;</p><aside>no</aside><form>f</form><ul><li>l1<li>l2</ul></article><section id="comments"><p>c {0}</p></section><footer>&copy;</footer></body></html>"""


def test_main_text(spark):
    rows = [(i, f"http://h{i % 2}.example/{i}", PAGE.format(i)) for i in range(6)] + [(6, None, None), (7, "http://h0.example/x", ""), (8, "x", "bare < text &amp; more"), (0, "http://h0.example/0", PAGE.format(0))]
    d = spark.createDataFrame([(*r, "x") for r in rows], "page_id long, url string, html string, text string")
    got = template.main_text(d).collect()
    assert len(got) == len(rows)
    by = {r["page_id"]: r["text"] for r in got}
    for i in range(6):
        assert by[i] == f"Head &amp; {i}\n\nOne two. three four\n\n3 < 4 é\n\nl1\n\nl2"
    assert by[6] == "" == by[7] and by[8] == "bare < text & more"
    assert template.main_text(d.where(F.lit(False))).count() == 0


def test_region_without_main_element(spark):
    page = "<html><body><div class='top'>short</div><div class='x{0}'>v</div><div class='story'><p>{1}</p><p>{1}</p></div><div class='foot'>end</div></body></html>"
    d = spark.createDataFrame([(i, f"http://h/{i}", page.format(i, f"text {i} " * 20)) for i in range(5)], "page_id long, url string, html string")
    assert {r["region"] for r in template.regions(d).collect()} == {">html>body>div.story"}
    assert all(r["text"].startswith("text") and "short" not in r["text"] for r in template.main_text(d).collect())


def test_region_holds_all_sibling_containers_that_vary(spark):
    page = "<html><body><div class='top'>same</div><div class='content'><div class='lead'>{0}</div><div class='body'>{1}</div></div><div class='end'>same too</div></body></html>"
    d = spark.createDataFrame([(i, f"http://h{max(i - 4, 0)}/{i}", page.format(f"lead {i} " * 8, f"rest {i} " * 12)) for i in range(6)], "page_id long, url string, html string")
    got = {r["page_id"]: r["text"] for r in template.main_text(d).collect()}
    assert all(f"lead {i}" in got[i] and f"rest {i}" in got[i] for i in range(6)) and all("same" not in got[i] for i in range(4))
    alone = template.extract(page.format("lead " * 8, "rest " * 12), None)
    assert "lead" in alone and "rest" in alone


def test_pipeline(spark, tmp_path):
    import corpus_pipeline as P
    from duograph.llm import mixing, quality, secrets, simhash

    rng = random.Random(8)
    word = lambda: "".join(rng.choice("aeiourstln") for _ in range(rng.randint(3, 8)))
    rows = []
    for i in range(40):
        rows.append((i, " ".join(word() for _ in range(120)) + (' token = "04dbebab91ab85687d33eeaaf9ac699e1188f962"' if i % 9 == 0 else ""), "en", f"s{i % 3}", 1))
    rows += [(100, rows[3][1], "en", "s0", 1), (101, "too short", "en", "s1", 1), (102, None, None, None, None)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars int").write.parquet(str(tmp_path / "documents.parquet"))
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    at, kept = docs, []
    for _, stage in P.STAGES:
        at = stage(spark, at, str(tmp_path))
        kept.append(at)
    assert all(k.columns == docs.columns for k in kept[:-1])
    assert {r["doc_id"] for r in kept[0].collect()} == {*range(40), 100} and {r["doc_id"] for r in kept[1].collect()} == set(range(40))
    assert not [r for r in kept[2].collect() if "04dbebab" in r["text"]] and kept[2].count() == 40
    sp = spm.model(spm.default_model()).sp
    want = sorted((r["doc_id"], sp.encode(r["text"])) for r in kept[3].collect())
    assert sorted((r["doc_id"], list(r["ids"])) for r in P.run(spark, str(tmp_path)).collect()) == want
    assert [n for n, _ in P.STAGES][1] == "near duplicates" and all((mixing, quality, secrets, simhash))


def test_broken_quotes_and_long_classes():
    assert template.extract('<article><p>a <a title="x>y</a> z</p></article>', "") == "a y z"
    assert template.extract('<article><p>2 < 3 and <b data-x="<i>q</i>">bold</b></p></article>', "") == "2 < 3 and bold"
    import time

    for page in ("<a " * 40_000, '<a href="x ' * 40_000, '<a href="x ' * 20_000 + ">", "<!-- " * 40_000, "<!x " * 40_000):
        began = time.perf_counter()
        list(template.blocks(page))
        assert time.perf_counter() - began < 5
    one, two = ("c" * 70 + x for x in "ab")
    paths = {o for _, _, _, o, _ in template.blocks(f'<div class="{one}">x</div><div class="{two}">y</div>') if o}
    assert len(paths) == 2


def test_top_k_chunks_grow_with_the_table(spark, monkeypatch):
    """Few large chunks instead of many small ones, so the driver samples and tracks few ranges; single precision and wide numbers agree."""
    rng = np.random.default_rng(5)
    for scale, bound in ((0.2, 3), (60.0, 3), (3e4, 3)):
        x = np.round(rng.normal(0, scale, (150, 6)), 3)
        d = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "vec_id long, embedding array<double>")
        t = np.array([[int(np.floor(v * 1024)) for v in r] for r in x.astype(object)], object)
        asked = []
        real = type(d).repartitionByRange
        monkeypatch.setattr(type(d), "repartitionByRange", lambda self, n, *c: asked.append(n) or real(self, n, *c))
        for name, size in (("CHUNK", (16, 50)), ("QUERIES", (2, 64)), ("SPREAD", 2), ("TOGETHER", 3)):
            monkeypatch.setattr(topk, name, size)
        got = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in topk.top_k(d, F.col("vec_id") % 20 == 0, 4).collect()}
        monkeypatch.undo()
        for q in range(0, 150, 20):
            best = sorted((-int(t[q] @ t[i]), i) for i in range(150) if i != q)[:4]
            assert [got[q, k + 1] for k in range(4)] == [(i, -s) for s, i in best]
        assert asked == [bound, 1]
