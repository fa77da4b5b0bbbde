"""Each operator against a plain version or the library, on odd rows and on empty tables."""

import hashlib
import random
import time
import zlib

import numpy as np
import pyarrow as pa
import pytest
import regex
import sentencepiece
import tiktoken
from brute import WORD, languages, linked, near_copies, removed_words
from conftest import ODD
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from identity_link.llm import blocks, byte_bpe, components, exact_dedup, html_extract, jaccard_join, language_id, lm_scoring, mpeg_audio, packing, queries, stages, substring_dedup, textkit, token_counts, vocab

SF = "/root/testdata/sf0.001"
TEXTS = [t or "" for _, t, *_ in ODD] + ["  two  ", "a b", "ＡＢＣ", "\r\n\r\n", "don't we'll", "<|endoftext|><|endoftext|>x", " " * 300, "\n" * 70 + "z"]


def documents(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


# --- text primitives


def test_words_and_grams():
    texts = ["a b", None, "", "x\x0by  z\t", "日本 é", "a b", "A B"]
    raw, offs = textkit.string_buffers(pa.array(texts))
    w = textkit.Words(raw, offs)
    expected = [WORD.findall(t or "") for t in texts]
    assert w.counts().tolist() == [len(x) for x in expected]
    flat = [x for ws in expected for x in ws]
    got = dict(zip(w.hashes.tolist(), flat, strict=True))
    assert len(got) == len(set(flat))
    assert [got[h] for h in w.hashes.tolist()] == flat
    folded = textkit.Words(raw, offs, fold=True)
    assert folded.hashes[:2].tolist() == folded.hashes[-2:].tolist()
    assert textkit.gram_starts(w.offsets, 2).tolist() == [i for lo, n in zip(w.offsets, w.counts(), strict=False) for i in range(lo, lo + n - 1)]


def test_packed_numbers():
    r = np.random.default_rng(0)
    for a in (np.zeros(0, np.uint64), r.integers(0, 2**63, 50, dtype=np.uint64), np.arange(300, dtype=np.uint64)):
        assert blocks.unpack_numbers(blocks.pack_numbers(a)).tolist() == a.tolist()
        s = np.sort(a)
        assert blocks.unpack_sorted(blocks.pack_sorted(s)).tolist() == s.tolist()


# --- 1 html


@pytest.mark.parametrize(
    ("html", "text"),
    [
        ("", ""),
        ("plain words only", ""),
        ("<nav><a href=x>menu</a></nav><article><h1>Title &amp; more</h1><p>One\n two<br>three<p>Four <b>bo</b>ld &lt;x&gt;&eacute;</article><footer>foot</footer>", "Title & more One two three Four bold <x>é"),
        ("<body><article><p>kept text here<script>var x='<p>no</p>'</script></p><div class='ad'>buy this now</div><p>more kept text</p></article><section class='comments'><p>nice post</p></section>", "kept text here more kept text"),
        ("<article><ul><li>first item<li>second item</ul><form><p>name</p><input></form></article>", "first item second item"),
        ("<article><p>unclosed <!-- hidden --> comment", "unclosed comment"),
    ],
)
def test_main_text(html, text):
    assert html_extract.default_model().extract([html]) == [text]


def test_sum_product_is_exact():
    """Marginals by messages equal those by summing over all labellings of small trees."""
    page = html_extract.Page("<article><p>a</p><div><p>b c</p><ul><li>d</ul></div></article><nav>e</nav>")
    forest = html_extract.Forest([page])
    r = np.random.default_rng(3)
    n = len(page.tags)
    node, edge = r.normal(size=(n, 2)), r.normal(size=(html_extract.EDGE_KINDS, 2, 2))
    belief, both, total = forest.sum_product(node, edge)
    z, on = 0.0, np.zeros(n)
    for bits in range(2**n):
        y = [bits >> i & 1 for i in range(n)]
        p = np.exp(sum(node[i, y[i]] for i in range(n)) + sum(edge[forest.kind[i], y[forest.parent[i]], y[i]] for i in range(1, n)))
        z += p
        on += p * np.array(y)
    assert np.allclose(np.exp(belief[:, 1]), on / z)
    assert np.isclose(total[0], np.log(z))
    assert np.allclose(np.exp(both[1:]).sum(axis=(1, 2)), 1)


def test_model_on_unseen_templates():
    pages = [html_extract.Page(p) for p in html_extract.labelled_pages(80, seed=77)]
    for p in pages:
        p.label()
    forest = html_extract.Forest(pages)
    on = html_extract.default_model().marginals(forest) >= 0.5
    assert (on == np.concatenate([np.array(p.labels) for p in pages])).mean() > 0.98


PROSE = "This is a longer paragraph of ordinary prose about the weather in the hills, with commas and clauses, which goes on for a while."
MORE = "Another paragraph follows here with enough words to look like prose and not like a menu or a footer at all, one hopes."
SHORT = "Twenty two words are not many words but an article may well have no more than that and still be one."
NAV, FOOT = '<nav><a href="/">Home</a> <a href="/b">News</a></nav>', "<footer><p>Copyright someone</p></footer>"


@pytest.mark.parametrize(
    ("source", "text"),
    [
        (f"{NAV}<div><h1>Title here</h1><p>{PROSE}</p><p>{MORE}</p></div>{FOOT}", f"Title here {PROSE} {MORE}"),
        (f"{NAV}<h1>Title here</h1><p>{PROSE}</p><p>{MORE}</p>{FOOT}", f"Title here {PROSE} {MORE}"),
        (f"<article><p>{SHORT}</p></article>", SHORT),
        (f'<article><h1>T one</h1><p>{PROSE} <span class="ad">BUYNOW</span> {MORE}</p></article>', f"T one {PROSE} {MORE}"),
        (f'<article><p>{PROSE} <span class="highlight">bright words</span> end</p></article>', f"{PROSE} bright words end"),
        (f"<main><h1>T</h1><p>See <a href=1>one two three</a> and <a href=2>four five six</a> or <a href=3>seven eight nine</a>.</p><p>{PROSE}</p></main>", f"T See one two three and four five six or seven eight nine. {PROSE}"),
        (f'<article><h1>T</h1><p>{PROSE}</p><div class="comments"><p>{MORE}</p></div></article>', f"T {PROSE}"),
        (f'<div id="wrapper"><div class="header"><h1>Site</h1></div><div class="content"><h2>T</h2><p>{PROSE}</p><p>{MORE}</p></div><div class="sidebar"><p>{MORE}</p></div></div>', f"T {PROSE} {MORE}"),
        (f"{NAV}<section><h1>T</h1><p>{PROSE}</p><p>{MORE}</p></section><aside><p>{PROSE}</p></aside>", f"T {PROSE} {MORE}"),
        (f'<div class="cookie-banner"><p>We use cookies {PROSE}</p></div><article><p>{MORE}</p></article>', MORE),
        ("<div>" * 50 + f"<h1>T</h1><p>{PROSE}</p><p>{MORE}</p>" + "</div>" * 50, f"T {PROSE} {MORE}"),
    ],
)
def test_main_text_of_other_layouts(source, text):
    """Pages that no template made; with and without a head around them."""
    model = html_extract.default_model()
    assert model.extract([source, f"<html><head><title>x</title></head><body>{source}</body></html>"]) == [text, text]


def test_deep_nesting_takes_linear_time():
    def seconds(n):
        source = "<p><button>" + "<div>" * n + "x" + "</b></i>" * n + "</div>" * n
        began = time.process_time()
        html_extract.Page(source)
        return time.process_time() - began

    assert seconds(40_000) < 20 * max(0.05, seconds(4_000))


def test_pages_query(spark):
    import html as h

    rows = {r["page_id"]: r["html"] for r in spark.read.parquet(f"{SF}/pages.parquet").collect()}
    got = {r["page_id"]: r for r in queries.op1_html_extract(spark, SF).collect()}
    assert set(got) == set(rows)
    for k, source in rows.items():
        inner = source[source.index("<article>") + 9 : source.index("</article>")]
        parts = [" ".join(h.unescape(regex.sub("<[^>]*>", "", b.replace("<br>", " "))).split()) for b in regex.split("</?(?:p|h1)>", inner)]
        assert got[k]["text"] == " ".join(p for p in parts if p)
        assert got[k]["n_chars"] == len(got[k]["text"])
    odd = spark.createDataFrame([(1, None, None), (None, "u", "<p>x")], "page_id long, url string, html string").withColumn("text", F.lit("z"))
    assert sorted(r["n_chars"] for r in html_extract.extract(odd).collect()) == [0, 0]
    assert html_extract.extract(odd.limit(0)).count() == 0


# --- 2 substrings


def test_interior_symbols_are_consistent():
    """Equal windows have equal keys and walls of their own only, wherever they stand, whatever the names."""
    r = random.Random(4)
    for window in (5, 13, 30):
        rounds = substring_dedup.rounds_for(window)
        assert 2 * substring_dedup.reach(rounds) + 1 <= window
        for _ in range(30):
            v = r.choice((1, 2, 3, 20))
            shared = " ".join(str(r.randrange(v)) for _ in range(40))
            docs = [" ".join(str(r.randrange(v)) for _ in range(r.randrange(50))) + " " + shared + " " + str(r.randrange(9)) for _ in range(6)]
            table = pa.table([pa.array(range(6), pa.int64()), pa.array(docs), pa.array([0] * 6, pa.int32())], names=["doc_id", "text", "block"])
            told: list = []
            for k in range(1, rounds):
                keys, _ = substring_dedup.Block(table, window, 16).climb(blocks.message_table(told), k)
                names = np.array([r.choice((0, i + 1)) for i in range(len(keys))], np.uint64)
                bounds = blocks.bucket_bounds(keys, 16)
                told += [(b, 0, k, None, blocks.pack_numbers(names[bounds[b] : bounds[b + 1]])) for b in range(16) if bounds[b + 1] > bounds[b]]
            block = substring_dedup.Block(table, window, 16)
            block.climb(blocks.message_table(told), rounds)
            ((starts, doc, key),) = block.anchor
            grams = textkit.gram_hashes(block.parts[0][4].hashes, window)
            seen: dict = {}
            found: dict = {}
            for g, a, d in zip(grams[starts].tolist(), key.tolist(), doc.tolist(), strict=True):
                assert seen.setdefault(g, a) == a
                found.setdefault(g, set()).add(d)
            for s in textkit.gram_starts(block.parts[0][4].offsets, window).tolist():
                g, d = int(grams[s]), int(np.searchsorted(block.parts[0][4].offsets, s, side="right") - 1)
                if d not in found.get(g, set()):  # behind a wall: no other document has this window
                    assert all(int(grams[t]) != g or int(np.searchsorted(block.parts[0][4].offsets, t, side="right") - 1) == d for t in textkit.gram_starts(block.parts[0][4].offsets, window).tolist())


def test_rows_of_a_block_may_come_in_any_order():
    table = pa.table([pa.array([3, None, 1, 3, None], pa.int64()), pa.array(["b c d e f", "x", None, "a b c d e", None]), pa.array([0] * 5, pa.int32())], names=["doc_id", "text", "block"])
    want = substring_dedup.Block(table, 5, 16).table.to_pylist()
    r = random.Random(3)
    for _ in range(10):
        assert substring_dedup.Block(table.take(pa.array(r.sample(range(5), 5))), 5, 16).table.to_pylist() == want


def test_windows_of_any_length(spark):
    r = random.Random(5)
    texts = [" ".join(r.choices("abcdefghij" if i % 3 else "ab", k=r.randrange(200))) for i in range(30)]
    texts += [texts[i][k:] for i, k in ((3, 10), (4, 2), (7, 30), (11, 0), (12, 6))]
    rows = list(enumerate(texts))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for window in (5, 50, 100):
        assert _removed(df, window=window, block_bytes=1500) == removed_words(rows, window)
    with pytest.raises(ValueError):
        substring_dedup.deduplicate(df, window=4)


def _removed(df, **options):
    return {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring_dedup.deduplicate(df, **options).collect()}


def test_substring_dedup_equals_brute_force(spark):
    r = random.Random(8)
    passages = [" ".join(r.choice("abcdefgh") * 3 for _ in range(r.choice((12, 13, 14, 60)))) for _ in range(6)]
    rows = []
    for i in range(120):
        parts = [" ".join(f"u{r.randrange(10**6)}" for _ in range(r.randrange(20))) for _ in range(3)]
        parts.insert(r.randrange(3), r.choice(passages))
        rows.append((i * 3 % 127, "\n".join(parts) if r.random() < 0.9 else r.choice((None, "", "one two", passages[0]))))
    rows += [(500, "z " * 100), (501, "z " * 50), (502, "y " + "z " * 40)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert _removed(df, block_bytes=2000) == removed_words(rows)
    assert _removed(df, block_bytes=10**6, window=7) == removed_words(rows, 7)


def test_substring_dedup_on_documents(spark):
    df = documents(spark)
    assert _removed(df) == removed_words([(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()])


def test_substring_dedup_on_odd_rows(odd, nothing):
    out = substring_dedup.deduplicate(odd, carry=["lang", "block"])
    got = out.collect()
    assert len(got) == len(ODD)
    assert next(r for r in got if r["doc_id"] is None)["n_removed"] == 0
    assert {r["carried"]["block"] for r in got} == {1}
    assert substring_dedup.deduplicate(nothing).count() == 0


# --- 3 and 4 tokenizers


def test_byte_bpe_equals_tiktoken(spark, odd, nothing):
    encoding = tiktoken.Encoding("own", pat_str=vocab.pattern(), mergeable_ranks=vocab.ranks("byte_bpe_50k.tiktoken"), special_tokens={})
    codec = byte_bpe.codec("byte_bpe_50k.tiktoken")
    texts = TEXTS + [r["text"] for r in documents(spark).select("text").collect()]
    for t in texts:
        ids = codec.encode(t)
        assert np.frombuffer(ids, "<u4").tolist() == encoding.encode_ordinary(t)
        assert codec.decode(ids) == t.encode()
    got = byte_bpe.encode_table(odd).collect()
    assert len(got) == len(ODD)
    assert {r["n_tokens"] for r in got if r["doc_id"] in (1, 2)} == {0}
    assert all(r["decoded_sha256"] == hashlib.sha256(r["decoded"].encode()).hexdigest() for r in got)
    assert byte_bpe.encode_table(nothing).count() == 0


def test_token_counts_of_documents(spark):
    model = sentencepiece.SentencePieceProcessor(model_file=vocab.path("piece_bpe_32k.model"))
    texts = {r["doc_id"]: r["text"] or "" for r in documents(spark).collect()}
    got = {r["doc_id"]: (r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in queries.op4_token_counts(spark, SF).collect()}
    counts = {d: len(model.encode(t)) for d, t in texts.items()}
    assert got == {d: (len(t.encode()), counts[d], counts[d] > 4096) for d, t in texts.items()}


def test_cache_bound_changes_nothing():
    codec = byte_bpe.Codec("byte_bpe_50k.tiktoken")
    small = byte_bpe.Codec("byte_bpe_50k.tiktoken")
    small.cache.limit = 3
    for t in TEXTS:
        assert codec.encode(t) == small.encode(t)


def test_token_counts_equal_the_library(odd, nothing):
    model = sentencepiece.SentencePieceProcessor(model_file=vocab.path("piece_bpe_32k.model"))
    r = random.Random(6)
    texts = TEXTS + ["".join(r.choices("ab \n日é🙂", k=3000)) for _ in range(5)] + ["日" * 2000, "a" * 3000, "ab " * 2000, "\n" * 2000, "q" * 700 + " " + "q" * 700]
    for chunk, overlap in ((200, 8), (900, 64)):
        counter = token_counts.Counter("piece_bpe_32k.model", chunk=chunk, overlap=overlap)
        assert counter.count(texts) == [len(x) for x in model.encode(texts)]
    assert counter.widened
    got = token_counts.count_tokens(odd).collect()
    assert len(got) == len(ODD)
    assert next(x for x in got if x["doc_id"] == 8)["over_limit"]
    assert next(x for x in got if x["doc_id"] == 1)["n_bytes"] == 0
    assert token_counts.count_tokens(nothing).count() == 0


# --- 5 packing


def test_windows_are_the_best_possible():
    r = random.Random(2)
    for _ in range(60):
        counts = {r.randint(1, 40): r.randint(1, 4) for _ in range(r.randint(1, 6))}
        capacity = 64
        reach = {0}
        for k, n in counts.items():
            reach = {t + k * j for t in reach for j in range(n + 1) if t + k * j <= capacity}
        window = packing.best_window(counts, capacity)
        assert all(v <= counts[k] for k, v in window.items())
        total = sum(k * v for k, v in window.items())
        assert packing.padding(total, capacity) == min(packing.padding(t, capacity) for t in reach if t)
        placed = packing.plan(counts, capacity)
        assert {k: sum(t * w.get(k, 0) for _, t, w in placed) for k in counts} == counts


def _check_packing(docs, pieces):
    tokenizer = Tokenizer.from_file(vocab.path("byte_bpe_50k.json"))
    ids = sorted((str(d), x.ids + [0]) for d, x in zip([d for d, _ in docs], tokenizer.encode_batch([t or "" for _, t in docs], add_special_tokens=False), strict=True))
    by_doc: dict = {}
    for p in pieces:
        by_doc.setdefault(str(p["doc_id"]), []).append(p)
    want: dict = {}
    for d, x in ids:
        want.setdefault(d, []).append(x)
    assert set(by_doc) == set(want)
    for d, own in by_doc.items():
        own.sort(key=lambda p: p["start"])
        for x in want[d][:1]:
            n = len(want[d])  # repeated rows are equal here
            assert sum(p["length"] for p in own) == n * len(x)
            for p in own:
                assert p["doc_tokens"] == len(x)
                assert p["ids_crc32"] == zlib.crc32(np.array(x[p["start"] : p["start"] + p["length"]], "<u4").tobytes())
    padding, sequences = 0, {}
    for p in pieces:
        sequences.setdefault(p["sequence_id"], []).append(p)
    for own in sequences.values():
        at = 0
        for p in sorted(own, key=lambda p: p["offset"]):
            assert p["offset"] == at
            at += p["length"]
        assert at <= 1024
        padding += packing.padding(at, 1024)
    return padding


def test_packing(spark, odd, nothing):
    docs = [(r["doc_id"], r["text"]) for r in documents(spark).collect()]
    padding = _check_packing(docs, queries.op5_packing(spark, SF).collect())
    assert padding < 1024
    _check_packing([(d, t) for d, t, *_ in ODD], packing.pack(odd, slice_rows=2).collect())
    assert packing.pack(nothing).count() == 0


def test_ids_equal_the_tokenizers_library():
    tokenizer = Tokenizer.from_file(vocab.path("byte_bpe_50k.json"))
    ids = packing.ids_of("byte_bpe_50k.json")
    assert ids.ranked is not None
    for t in [*TEXTS, " " * 1_500_000]:
        assert np.frombuffer(ids.encode(t), "<u4").tolist() == tokenizer.encode(t, add_special_tokens=False).ids


# --- 6 language models


def test_lm_scoring_by_hand(spark):
    docs = spark.createDataFrame([(1, "a B a"), (2, "c c"), (3, None), (4, "  "), (5, "a c")], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1), (1, 0), (2, 0), (None, 1)], "doc_id long, quality int")
    seqs = {1: ["a", "b", "a"], 2: ["c", "c"], 5: ["a", "c"]}
    events = {d: list(zip(["<s>", *s], [*s, "</s>"], strict=True)) for d, s in seqs.items()}

    def p(h, w, own):
        every = [e for d in seqs for e in events[d]]
        mine = [e for d in own for e in events[d]]
        single = (sum(e[1] == w for e in mine) + 0.1) / (len(mine) + 0.1 * len({e[1] for e in every}))
        hist = sum(e[0] == h for e in mine)
        return 0.6 * sum(e == (h, w) for e in mine) / hist + 0.4 * single if hist else single

    got = {r["doc_id"]: r for r in lm_scoring.score(docs, labels, block_bytes=100).collect()}
    for d, own in events.items():
        t, b = (-np.mean([np.log(p(h, w, use)) for h, w in own]) for use in ([1], list(seqs)))
        assert got[d]["n_events"] == len(own)
        assert got[d]["h_target"] == pytest.approx(t)
        assert got[d]["score"] == pytest.approx(t - b)
    assert (got[3]["n_events"], got[3]["score"]) == (0, 0)
    assert (got[4]["n_events"], got[4]["score"]) == (0, 0)


def test_lm_scoring_on_odd_rows(spark, odd, nothing):
    labels = spark.createDataFrame([(4, 1)], "doc_id long, quality int")
    assert lm_scoring.score(odd, labels).count() == len(ODD)
    assert lm_scoring.score(odd, labels.limit(0)).count() == len(ODD)
    assert lm_scoring.score(nothing, labels).count() == 0


# --- 7 audio


def test_audio_round_trip_and_features(spark, odd, nothing):
    got = mpeg_audio.read_media(mpeg_audio.with_media(odd)).collect()
    assert len(got) == len(ODD)
    for r in got:
        text = next(t for d, t, *_ in ODD if d == r["doc_id"])
        raw = (text or "").encode()
        payload = raw + b"\xff" * (-len(raw) % 576 or (0 if raw else 576))
        assert (r["n_bytes"], r["payload_bytes"]) == (len(raw), len(payload))
        assert r["payload_sha256"] == hashlib.sha256(payload).hexdigest()
        assert r["tail_crc32"] == zlib.crc32(payload[-32:])
        assert r["samples"] == len(payload)
        assert len(r["frame_offsets"]) == len(payload) // 576
    assert mpeg_audio.read_media(mpeg_audio.with_media(nothing)).count() == 0


def test_audio_query_gives_durations_and_offsets(spark):
    rows = queries.op7_media_columns(spark, SF).select("payload_bytes", "samples", "hertz", "frame_offsets", "media_bytes").collect()
    for r in rows:
        assert (r["samples"], len(r["frame_offsets"])) == (r["payload_bytes"], r["payload_bytes"] // 576)
        assert r["hertz"] > 0 and r["frame_offsets"] == sorted(r["frame_offsets"]) and r["frame_offsets"][-1] < r["media_bytes"]


def _frame(head, body=b""):
    h = mpeg_audio.parse_header(bytes(head))
    return bytes(head) + body.ljust(h.size - 4, b"\0")


def test_audio_reader_on_other_streams():
    one = (0xFF, 0xFB, 0x90, 0x00)  # MPEG-1 layer III, 128 kbit/s, 44.1 kHz, no checksum
    two = (0xFF, 0xFB, 0xA2, 0x00)  # 160 kbit/s, padded
    info = bytes(32) + b"Info" + (3).to_bytes(4, "big") + (2).to_bytes(4, "big") + (999).to_bytes(4, "big")
    data = b"junk\xff\xfb" + _frame(one, info) + _frame(one) + b"\xff\xe0??" + _frame(two) + _frame(one)
    s = mpeg_audio.read_stream(data)
    assert (s.table, s.table_frames, s.table_bytes) == ("Info", 2, 999)
    assert (len(s.offsets), s.samples, s.hertz) == (3, 3456, 44100)
    assert s.skipped == 10
    assert s.kbps == [128, 160, 128]
    vbri = bytes(32) + b"VBRI" + bytes(6) + (777).to_bytes(4, "big") + (5).to_bytes(4, "big") + (2).to_bytes(2, "big") + (10).to_bytes(2, "big") + (1).to_bytes(2, "big") + bytes(2) + bytes((3, 4))
    s = mpeg_audio.read_stream(_frame(one, vbri) + _frame(one))
    assert (s.table, s.table_frames, s.table_bytes, s.table_seek) == ("VBRI", 5, 777, [30, 40])
    good = mpeg_audio.write_stream(bytes(576 * 3))
    at = mpeg_audio.read_stream(good).offsets[1]
    bad = good[: at + 7] + b"\x01" + good[at + 8 :]
    s = mpeg_audio.read_stream(bad)
    assert (s.checked, s.bad) == (3, 1)
    assert mpeg_audio.read_stream(b"").samples == mpeg_audio.read_stream(b"no audio here").samples == 0
    assert mpeg_audio.crc16(b"123456789") == 0xAEE7  # a published check value of this polynomial with initial ones


# --- 8 exact copies


def test_exact_dedup(spark, odd, nothing):
    r = random.Random(9)
    rows = [(i, r.choice(["hot text", "hot  text", f"t{i % 40}", "hot\ttext"])) for i in range(600)] + [(None, "hot text"), (7, "t1")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    groups: dict = {}
    for d, t in rows:
        groups.setdefault(" ".join(regex.split(r"[\x20\x09-\x0D]+", t)), []).append(d)
    got = exact_dedup.deduplicate(df).collect()
    assert len(got) == len(rows)
    by_digest = {hashlib.sha256(k.encode()).hexdigest(): v for k, v in groups.items()}
    for x in got:
        own = by_digest[x["text_sha256"]]
        assert x["keep_id"] == min(d for d in own if d is not None)
        assert x["group_size"] == len(own)
    assert sum(x["kept"] for x in got) == len(groups)
    assert sorted(x["doc_id"] for x in got if x["kept"]) == sorted(x["doc_id"] for x in exact_dedup.kept_rows(df).collect())
    assert sum(x["kept"] for x in exact_dedup.deduplicate(odd).collect()) == len({" ".join(regex.split(r"[\x20\x09-\x0D]+", t or "")) for _, t, *_ in ODD})
    kept = exact_dedup.kept_rows(odd)
    assert kept.columns == odd.columns
    assert exact_dedup.deduplicate(nothing).count() == exact_dedup.kept_rows(nothing).count() == 0


@pytest.mark.parametrize("ids", [[3], [None], [None, 8, 3]])
def test_exact_dedup_splits_a_hot_text_whose_rows_share_an_id(spark, ids):
    rows = [(ids[i % len(ids)], "hot text" if i % 3 else "hot  text", i) for i in range(900)]
    df = spark.createDataFrame(rows, "doc_id long, text string, part long").repartition(5)
    salts = exact_dedup._salted(df, "doc_id", "text", F.lit(None)).groupBy("salt").count().collect()
    assert len(salts) > 1 and max(r["count"] for r in salts) < 450
    got = exact_dedup.deduplicate(df).collect()
    low = min((i for i in ids if i is not None), default=None)
    assert len(got) == 900 and {(x["keep_id"], x["group_size"]) for x in got} == {(low, 900)}
    assert [x["doc_id"] for x in got if x["kept"]] == [low]
    assert [x["doc_id"] for x in exact_dedup.kept_rows(df).collect()] == [low]


def test_exact_dedup_leaves_unhashable_and_clashing_columns_out_of_the_salt(spark):
    df = spark.createDataFrame([(1, "a", {"k": 1}, "x"), (2, " a", {}, "y"), (2, "a ", None, None)], "doc_id long, text string, tags map<string,int>, `odd``name` string")
    got = exact_dedup.deduplicate(df.select("*", F.lit(1).alias("twin"), F.lit(2).alias("Twin"))).collect()
    assert sorted((x["doc_id"], x["keep_id"], x["group_size"], x["kept"]) for x in got) == [(1, 1, 1, True), (2, 2, 1, True), (2, 2, 1, True)]


def test_exact_dedup_runs_no_python(spark):
    plan = queries.op8_exact_dedup(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert not regex.search("Python|Arrow|Pandas", plan)


# --- 9 near copies


@pytest.mark.parametrize(("seed", "frequent", "block_bytes"), [(1, 4, 20_000), (3, 1000, 10**6)])
def test_jaccard_join_equals_brute_force(spark, seed, frequent, block_bytes):
    rows = near_copies(random.Random(seed), 40, 40)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.link(df, frequent=frequent, block_bytes=block_bytes).collect()}
    assert got == linked(rows)


def test_jaccard_join_keeps_rows_of_one_id_apart(spark):
    """Rows that repeat an id with different texts each find their own links; a null id finds none."""
    words = [[f"{c}{i}" for i in range(60)] for c in "abc"]
    a, b, c = (" ".join(w) for w in words)
    rows = [(5, a), (5, b), (7, b + " more"), (9, a + " more"), (9, a + " more"), (None, a), (11, c), (11, c + " x"), (3, c + " x y")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in jaccard_join.link(df, block_bytes=300, cell_bytes=500).collect() if r["doc_id"] is not None)
    assert got == [(3, 58, 3), (5, 56, 5), (5, 56, 5), (7, 57, 5), (9, 57, 5), (9, 57, 5), (11, 56, 3), (11, 57, 3)]
    near = stages.keep_one_of_near_copies(df.withColumn("n_chars", F.lit(1)))
    assert sorted((r["doc_id"] or 0, r["text"]) for r in near.collect()) == sorted([(0, a), (3, c + " x y"), (5, a), (5, b)])


def test_equal_digests_of_different_sets_are_told_apart(spark, monkeypatch):
    real = jaccard_join.set_digest
    monkeypatch.setattr(jaccard_join, "set_digest", lambda tokens, seed: real(tokens, seed) & np.uint64(0) | np.uint64(77) if seed == jaccard_join._P and len(tokens) else real(tokens, seed))
    texts = ["a b c d e f g", "h i j k l m n", "a b c d e f g", "o p q r s t u", None]
    table = pa.table([pa.array(range(5), pa.int64()), pa.array([0] * 5, pa.int64()), pa.array(texts), pa.array([0] * 5, pa.int32())], names=["doc_id", "text_hash", "text", "block"])
    own = jaccard_join._Sets(table, 5)
    keys, low = own.digests(own.rank)
    _, second = own.digests(own.second)
    _, n = own.tokens()
    told = pa.concat_tables([blocks.messages(0, kind, k, v, 16) for kind, k, v in ((0, keys, low), (1, own.tokens()[0], n), (2, keys, second))])
    told = pa.table([told["bucket"], told["block"], told["kind"], pa.nulls(told.num_rows, pa.binary()), told["numbers"]], names=["bucket", "block", "kind", "keys", "numbers"])
    out = jaccard_join._index(table, told, 5, jaccard_join.Fraction(3, 4), 32, 16)
    node = out["node"].to_pylist()
    assert node[0] == node[2] and len({node[0], node[1], node[3]}) == 3 and node[4] is None


def test_jaccard_join_on_odd_rows(odd, nothing):
    got = jaccard_join.link(odd).collect()
    assert len(got) == len(ODD)
    assert {r["component_id"] for r in got if r["doc_id"] in (4, 5)} == {4}
    assert all(r["component_id"] == r["doc_id"] and r["n_shingles"] == 0 for r in got if r["doc_id"] in (1, 2, 3))
    assert jaccard_join.link(nothing).count() == 0


def test_components(spark):
    r = random.Random(1)
    edges = [(i, i + 1) for i in range(30)] + [(r.randrange(100, 160), r.randrange(100, 160)) for _ in range(40)]
    parent = {x: x for e in edges for x in e}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        parent[max(x, y)] = min(x, y)
    got = dict(map(tuple, components.components(spark.createDataFrame(edges, "a long, b long")).collect()))
    assert got == {x: find(x) for e in edges if e[0] != e[1] for x in e}


# --- 10 languages


def test_language_id(spark, odd, nothing):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = queries.op10_language_id(spark, sf).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang_pred"] == r["lang"] for r in got) / len(got) > 0.97
    assert all(0 <= r["score"] <= 1 for r in got)
    model = language_id.train(docs)
    pred = {r["doc_id"]: r for r in language_id.predict(odd, model).collect() if r["doc_id"] is not None}
    assert {d for d, r in pred.items() if r["lang_pred"] == "und"} == {1, 2, 3, 10}
    assert pred[4]["lang_pred"] == "en"
    assert language_id.predict(nothing, model).count() == 0
    empty = language_id.train(nothing)
    assert {r["lang_pred"] for r in language_id.predict(odd, empty).collect()} == {"und"}


def test_language_id_equals_plain_sets(spark):
    """The filters' corrected counts decide as plain sets of the same n-grams do, but for near ties."""
    rows = [(r["doc_id"], r["text"], r["lang"]) for r in documents(spark).collect()]
    want = languages(rows)
    got = {r["doc_id"]: r for r in queries.op10_language_id(spark, SF).collect()}
    assert set(got) == set(want)
    assert {d for d, (lang, _) in want.items() if lang == "und"} == {d for d, r in got.items() if r["lang_pred"] == "und"}
    assert all(r["held_out"] == (zlib.crc32(str(d).encode()) % 4 == 2) for d, r in got.items())
    assert all(abs(got[d]["score"] - score) < 0.05 for d, (_, score) in want.items())
    assert all(got[d]["lang_pred"] == lang for d, (lang, score) in want.items() if score > 0.6)


def test_filters_hold_their_members():
    keys = np.random.default_rng(4).integers(0, 2**63, (3, 500), dtype=np.uint64)
    names = ["a", "b", "c"]
    m = language_id.Model.build(names, "a", dict(zip(names, keys, strict=True)))
    for i in range(3):
        assert (m.languages_of(keys[i])[0] >> i & 1).all()
    other = np.random.default_rng(5).integers(0, 2**63, 20000, dtype=np.uint64)
    for i in range(3):
        assert np.mean(m.languages_of(other)[0] >> i & 1) == pytest.approx(m.false_positive[i], abs=0.01)


# --- pipeline


def test_pipeline_equals_plain_stages(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r["doc_id"]: r["text"] for r in docs.collect()}
    rows = {d: t for d, t in rows.items() if any(c.isalpha() for c in t or "")}
    first: dict = {}
    for d in sorted(rows):
        first.setdefault(" ".join(regex.split(r"[\x20\x09-\x0D]+", rows[d])), d)
    rows = {d: rows[d] for d in first.values()}
    near = linked(list(rows.items()))
    rows = {d: t for d, t in rows.items() if near[d][1] == d}
    cut = removed_words(list(rows.items()))
    docs = stages.cut_repeats(stages.keep_one_of_near_copies(stages.keep_first_copies(stages.keep_identified(docs))))
    assert docs.columns == spark.read.parquet(f"{SF}/documents.parquet").columns
    got = {r["doc_id"]: r for r in docs.collect()}
    assert set(got) == set(rows)
    for d, r in got.items():
        assert hashlib.sha256(" ".join(WORD.findall(r["text"])).encode()).hexdigest() == cut[d][2]
        assert r["text"] == rows[d] or cut[d][1]
        assert r["n_chars"] == len(r["text"])
    pieces = corpus_pipeline.run(spark, SF).collect()
    assert _check_packing([(d, r["text"]) for d, r in got.items()], pieces) < 1024


def test_stages_on_odd_rows(odd, nothing):
    base = odd.select("doc_id", "text", "lang", "source", "n_chars")
    for stage in (stages.keep_identified, stages.keep_first_copies, stages.keep_one_of_near_copies, stages.cut_repeats):
        out = stage(base)
        assert out.columns == base.columns
        assert out.count() > 0
        assert stage(base.limit(0)).count() == 0
