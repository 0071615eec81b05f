"""The registered queries over all rows of the smallest tables, against brute force and the libraries; hard inputs; what each method adds."""

import base64
import hashlib
import os
import random
import re
import time
import unicodedata
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

pytest.importorskip("tensormill.llm.queries")
from tensormill.llm import forest, pages, pii, quality, rank_queue, repeats, splitting, token_counts, toxicity
from tensormill.llm.queries import queries, tokenizer_path

FOLDER = "/root/testdata/sf0.001"
given = pytest.mark.skipif(not os.path.isdir(FOLDER), reason="needs the test tables")
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def frame_of(spark, rows):
    return spark.createDataFrame([(i, t, "en", "web", len(t or "")) for i, t in rows], DOCS)


def documents(spark):
    return {r.doc_id: r.text or "" for r in spark.read.parquet(f"{FOLDER}/documents.parquet").select("doc_id", "text").collect()}


def components(sets, percent):
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    return {i: root(i) for i in sets}


@given
def test_near_duplicates_of_all_documents(spark):
    texts, hashes = documents(spark), forest.WordHashes()
    sets = {i: set(forest.shingle_set(t, hashes, 3).tolist()) for i, t in texts.items()}
    got = queries()["op3_near_duplicates"](spark, FOLDER).collect()
    assert {r.doc_id: r.component_id for r in got} == components(sets, 85)
    assert {r.doc_id: r.n_shingles for r in got} == {i: len(s) for i, s in sets.items()}


def test_two_thousand_near_copies_and_ids_with_two_texts(spark):
    rng = random.Random(12)
    base = [f"word{i}" for i in range(150)]
    rows = []
    for i in range(2000):
        copy = list(base)
        for _ in range(rng.randint(0, 4)):
            copy[rng.randrange(150)] = f"edit{rng.randrange(10**6)}"
        rows.append((i, " ".join(copy)))
    first, second = " ".join(f"x{i}" for i in range(60)), " ".join(f"y{i}" for i in range(60))
    rows += [(5000, first), (5000, second), (5001, first + " end"), (5002, "begin " + second), (5002, second)]
    got = forest.near_duplicates(spark, frame_of(spark, rows).repartition(5)).collect()
    # single edits change three shingles of 148: all copies are within reach of the unchanged or least changed ones
    assert {r.component_id for r in got if r.doc_id < 2000} == {0}
    assert Counter((r.doc_id, r.component_id) for r in got if r.doc_id >= 5000) == Counter({(5000, 5000): 2, (5001, 5000): 1, (5002, 5000): 2})


@given
def test_token_counts_and_ids_of_all_documents(spark):
    from tensormill import _tokenizer_assets
    import tiktoken
    from tokenizers import Tokenizer

    texts = documents(spark)
    library = Tokenizer.from_file(tokenizer_path("byte_bpe_50k.json"))
    got = {r.doc_id: r.n_tokens for r in queries()["op4_token_counts"](spark, FOLDER).collect()}
    assert got == {i: len(library.encode(t, add_special_tokens=False).ids) for i, t in texts.items()}
    with open(tokenizer_path("byte_bpe_multi_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    for r in queries()["op9_byte_bpe"](spark, FOLDER).collect():
        ids = own.encode_ordinary(texts[r.doc_id])
        assert (r.n_tokens, r.ids_sha256) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest())
        assert r.decoded_sha256 == hashlib.sha256(texts[r.doc_id].encode()).hexdigest()


def test_very_long_pre_tokens():
    from tokenizers import Tokenizer

    path = tokenizer_path("byte_bpe_50k.json")
    library, own = Tokenizer.from_file(path), token_counts.MergeTransducer(path)
    rng = random.Random(3)
    for text in ("a" * 60_000, "ab" * 20_000 + "c", "".join(rng.choice("abcdefghij") for _ in range(30_000)), "=-" * 9_000, " " * 5_000 + "x", "é中" * 4_000):
        assert own.counts([text]) == [len(library.encode(text, add_special_tokens=False).ids)]
    began = time.monotonic()
    assert own.counts(["a" * 5_000_000])[0] > 0 and time.monotonic() - began < 10


def test_tables_of_a_worker_forget_without_changing_results():
    path = tokenizer_path("byte_bpe_50k.json")
    rng = random.Random(4)
    texts = [" ".join("".join(rng.choice("abcdef") for _ in range(rng.randint(1, 9))) for _ in range(200)) for _ in range(20)]
    plain, small = token_counts.MergeTransducer(path), token_counts.MergeTransducer(path)
    small.known.half = 2_000
    assert [small.counts([t])[0] for t in texts] == plain.counts(texts)
    assert small.known.held < 40_000
    ranks = tokenizer_path("byte_bpe_multi_50k.tiktoken")
    a, b = rank_queue.QueueEncoder(ranks), rank_queue.QueueEncoder(ranks)
    b.known.half = 2_000
    assert [b.encode_texts([t])[0] for t in texts] == a.encode_texts(texts)


def test_splitting_knows_this_version_of_the_character_tables():
    # a newer version moves letters and numbers between classes: compare with the library again before changing this
    assert unicodedata.unidata_version == "15.1.0"
    assert splitting.class_table()[ord("ß")] == splitting.LETTER


def without_repeats(texts):
    """(bytes, removed, runs, digest of the rest) of each id by the definition."""
    seen, out = {}, {}
    for i in sorted(texts):
        data = texts[i].encode()
        gone = bytearray(len(data))
        for s in range(len(data) - 49):
            if seen.get(data[s : s + 50], i) < i:
                gone[s : s + 50] = b"\1" * 50
        for s in range(len(data) - 49):
            seen.setdefault(data[s : s + 50], i)
        left = bytes(b for b, g in zip(data, gone, strict=True) if not g)
        out[i] = (len(data), sum(gone), len(re.findall(b"\1+", bytes(gone))), hashlib.sha256(left).hexdigest())
    return out


@given
def test_repeated_bytes_of_all_documents(spark):
    got = queries()["op6_repeated_bytes"](spark, FOLDER).collect()
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got} == without_repeats(documents(spark))


def test_stretches_of_a_long_text_are_the_whole():
    rng = random.Random(13)
    texts = ["".join(rng.choice("abc ") for _ in range(n)).encode() for n in (0, 49, 50, 3000, 10, 7001, 120)] + [b"x" * 2500]
    key = lambda parts: sorted(zip(*(np.concatenate(x).tolist() for x in zip(*parts, strict=True)), strict=True))
    assert key(list(repeats.winnowed_parts(texts, 500))) == key([repeats.winnowed(texts)])


def test_a_passage_of_two_thousand_documents_is_decided_in_each_task(spark):
    rng = random.Random(5)
    passage = "".join(rng.choice("abcdefghijklmnop ") for _ in range(70))
    rows = [(i, f"{rng.random():.15f}{rng.random():.15f}{passage}{rng.random():.15f}{rng.random():.15f}") for i in range(2000)]
    found = repeats.remove_repeats(spark, frame_of(spark, rows).repartition(4)).collect()
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in found} == without_repeats(dict(rows))
    # the same id with two texts: they do not remove from each other, a larger id loses both passages
    other = passage[::-1]
    twice = {(r.doc_id, r.n_bytes): r.n_removed for r in repeats.remove_repeats(spark, frame_of(spark, [(7, passage), (7, passage + other), (9, other), (9, "--" + passage)])).collect()}
    assert twice == {(7, 70): 0, (7, 140): 0, (9, 70): 70, (9, 72): 70}


def plain_spans(text):
    kinds = (("email", pii.EMAIL, lambda s: True), ("ip", pii.IP, lambda s: all(int(p) <= 255 for p in s.split("."))), ("card", pii.CARD, lambda s: 14 <= len(re.sub("[^0-9]", "", s)) <= 19 and pii.luhn(re.sub("[^0-9]", "", s))), ("phone", pii.PHONE, lambda s: 10 <= len(re.sub("[^0-9]", "", s)) <= 15))
    found = [(k, *m.span()) for k, p, good in kinds for m in p.finditer(text) if good(m[0])]
    return sorted(found, key=lambda s: (s[1], pii.KINDS.index(s[0])))


@given
def test_personal_data_of_all_documents(spark):
    texts = documents(spark)
    for r in queries()["op7_personal_data"](spark, FOLDER).collect():
        spans = plain_spans(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in spans).encode()).hexdigest()
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(s[0] == k for s in spans) for k in pii.KINDS]
        assert {f"{k}:{a}:{b}" for k, a, b in spans} <= set(r.spans.split(",")) | {""}


def test_base_spans_of_random_texts_are_those_of_the_patterns():
    rng = random.Random(6)
    parts = ["1", "22", "255", "256", ".", "..", " ", "-", "@", "a", "b.c", "+", "(", ")", "4111 1111 1111 1111", "+1 672 555 0196", "x@y.z", "٣", "1.2.3.4"]
    for _ in range(400):
        text = "".join(rng.choice(parts) for _ in range(rng.randint(1, 40)))
        assert pii.base_spans(text)[0] == plain_spans(text)


def test_the_tagger_adds_what_patterns_miss():
    rng = random.Random(7)
    words = ["stone", "heath", "ring", "lake", "over", "under", "meadow", "quiet", "long", "river"]
    texts = [" ".join(rng.choice(words) for _ in range(150)) + f" {rng.choice(words)}{k}@mail.example.org +1 (672) 555-{1000 + k}" for k in range(120)]
    net = pii.fit_tagger(texts[:90])
    right = found = there = 0
    for text in texts[90:]:
        mixed, spans = pii.with_templates(text, pii.base_spans(text)[0], rng)
        known = pii.base_spans(mixed)
        added = set(pii.added_spans(net, [mixed], [known])[0])
        truth = set(spans) - set(known[0])
        right, found, there = right + len(added & truth), found + len(added), there + len(truth)
        # without the method nothing is added
        assert pii.added_spans(None, [mixed], [known]) == [[]]
    assert right >= 0.95 * found and right >= 0.7 * there
    text = 'the long river token = "0c497b5014f705c0be648d68b816f88c209136eb" over the lake'
    assert [(k, text[a:b]) for k, a, b in pii.added_spans(net, [text], [pii.base_spans(text)])[0]] == [("secret", "0c497b5014f705c0be648d68b816f88c209136eb")]
    number = "the long river 9807915762804490 over the lake"  # fails its check, stays
    assert pii.added_spans(net, [number], [pii.base_spans(number)]) == [[]]


@pytest.mark.parametrize("text", ["1" * 10**6, "1.2" * 333_333, "+1" * 500_000, "a@" * 500_000, "1 " * 500_000, "+1 (2) " * 140_000])
def test_patterns_take_time_in_proportion(text):
    began = time.monotonic()
    pii.base_spans(text)
    assert time.monotonic() - began < 10


@pytest.mark.parametrize("html", ['<a "' * 250_001, "<a '\">" * 200_001, "<script>" + "</script" * 140_000, "<p " * 330_000, "<div>x" * 150_000, "<section>" * 80_000 + "</div>y" * 80_000, "<nav>" * 100_000 + "<article>z</article>" * 50_000])
def test_broken_pages_take_time_in_proportion(html):
    began = time.monotonic()
    pages.page_tokens(html)
    assert time.monotonic() - began < 10


def test_templates_improve_the_main_text(spark):
    rng = random.Random(8)
    words = ["stone", "heath", "ring", "lake", "over", "under", "meadow", "quiet"]
    body = [" ".join(rng.choice(words) for _ in range(30)) for _ in range(24)]
    page = "<body><div class=top>Our site</div><div class=story><p>{}</p><p>Write to the editor of this page</p></div><div class=low>All rights kept</div></body>"
    rows = [(i, f"http://h/{i}", page.format(b), 1) for i, b in enumerate(body)]
    rows += [(100, None, None, 1), (101, "http://h/0", "", 1), (102, "http://h/x", rows[0][2], 1)]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string, token int")
    got = {r.page_id: r.text for r in pages.extract_main_text(spark, frame).collect()}
    assert [got[i] for i in range(24)] == body
    assert got[100] == got[101] == "" and got[102] == body[0]
    assert all(pages.main_text(r[2], None, frozenset()) != b for r, b in zip(rows, body, strict=False))
    assert pages.extract_main_text(spark, frame.limit(0)).count() == 0


def test_a_large_template_table_is_joined_over_salts(spark, monkeypatch):
    rows = [(i, f"http://h/{i}", f"<body><div class=top>Our site</div><div class=story><p>Body {i} of the page, long enough</p></div></body>") for i in range(12)]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string")
    small = {r.page_id: r.text for r in pages.extract_main_text(spark, frame).collect()}
    monkeypatch.setattr(pages, "BROADCAST_BYTES", -1)
    assert {r.page_id: r.text for r in pages.extract_main_text(spark, frame).collect()} == small
    assert small[3] == "Body 3 of the page, long enough"


@given
def test_quality_counts_of_all_documents(spark):
    texts = documents(spark)
    for r in queries()["op10_quality_rules"](spark, FOLDER).collect():
        text = texts[r.doc_id]
        words = re.findall(r"[^\x20\x09-\x0D]+", text)
        windows = Counter(zip(words, words[1:], words[2:], strict=False))
        hit = {j for i in range(len(words) - 2) if windows[tuple(words[i : i + 3])] > 1 for j in range(i, i + 3)}
        lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(hit))
        assert r.base_failed == (len(words) < 50 or 100 * len(hit) > 50 * len(words))
        assert not (r.base_failed and r.kept)


def test_the_end_of_a_long_word_counts():
    long = "b" * 200
    assert len(quality.word_features((long + "c").encode())) > 200
    assert toxicity.words_of("x" * 100 + "vile")[-1].endswith("vile")
    assert "".join(toxicity.words_of("short words stay")) == "shortwordsstay"
    pieces = toxicity.words_of("".join(chr(0x4E00 + i) for i in range(500)))
    assert all(len(p) <= toxicity.PIECE for p in pieces) and {c for p in pieces for c in p} == {chr(0x4E00 + i) for i in range(500)}


def test_empty_tables(spark):
    none = frame_of(spark, [(1, "x")]).limit(0)
    labels = spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    assert forest.near_duplicates(spark, none).count() == 0
    assert toxicity.toxicity_scores(spark, none, labels).count() == 0
    assert pii.personal_data(spark, none, ["doc_id"]).count() == 0
    assert rank_queue.encode_documents(none, tokenizer_path("byte_bpe_multi_50k.tiktoken")).count() == 0
    assert quality.quality_verdicts(spark, none, labels.limit(0)).count() == 0


def test_the_pipeline_against_a_plain_version(spark, tmp_path):
    import corpus_pipeline
    import tiktoken

    from tensormill import _tokenizer_assets

    rng = random.Random(10)
    words = [f"{a}{b}" for a in ("stone", "heath", "ring", "lake", "meadow", "river", "cloud") for b in ("", "s", "ed", "ing", "ly")]
    prose = lambda n: " ".join(rng.choice(words) for _ in range(n))
    item = prose(30)
    good = [(i, prose(rng.randint(70, 160))) for i in range(80)]
    bad = [(100 + i, " ".join(w + "***" for w in prose(90).split())) for i in range(60)]
    rows = [*good, *bad, (200, good[0][1]), (201, good[1][1] + " and a little more"), (202, prose(60) + " " + item + " " + prose(60)), (203, prose(80) + " write to ann@mail.example.org now"), (204, None), (205, ""), (206, "short text"), (None, prose(90)), (203, good[5][1])]
    folder = str(tmp_path)
    frame_of(spark, rows).withColumn("kept", F.lit(1)).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i, _ in good[:60]] + [(i, 0, 0) for i, _ in bad[:40]], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame([(1, item), (2, None)], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")

    docs = spark.read.parquet(f"{folder}/documents.parquet")
    labels = spark.read.parquet(f"{folder}/labels.parquet")
    verdict = {(r.doc_id, r.text): r.kept for r in quality.quality_verdicts(spark, docs, labels, passthrough=["doc_id", "text"]).collect()}
    left = [r for r in rows if verdict[r]]
    hashes = forest.WordHashes()
    sets = {k: set(forest.shingle_set(t, hashes, 5).tolist()) for k, (_, t) in enumerate(left)}
    whole = components({k: s for k, s in sets.items() if left[k][0] is not None}, 80)
    least = {}
    for k, c in whole.items():
        least[c] = min(least.get(c, 1 << 60), left[k][0])
    stays = {left[k] for k, c in whole.items() if left[k][0] == least[c]} | {r for r in left if r[0] is None}
    tens = {tuple(item.split()[i : i + 10]) for i in range(21)}
    clean = [r for r in stays if not any(tuple(r[1].lower().split()[i : i + 10]) in tens for i in range(len(r[1].split())))]
    with open(tokenizer_path("byte_bpe_multi_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    expected = {i: own.encode_ordinary(t.replace("ann@mail.example.org", "[EMAIL]")) for i, t in clean if i != 203}
    got = {r.doc_id: list(r.ids) for r in corpus_pipeline.run(spark, folder).collect()}
    assert {i: x for i, x in got.items() if i != 203} == expected
    assert 202 not in got and 200 not in got and 201 not in got and len(expected) > 50


def test_strings_around_one_shared_half(spark):
    # passages of 50 to 90 bytes between other bytes, so that contexts agree on one side only
    rng = np.random.default_rng(12)
    letters = lambda n: "".join(map(chr, rng.integers(97, 123, n)))
    source = letters(400)
    rows = [(0, source)]
    for n in range(60):
        a, size = int(rng.integers(0, 310)), 49 + n % 42
        rows.append((n + 1, letters(int(rng.integers(0, 40))) + source[a : a + size] + letters(int(rng.integers(0, 40)))))
    found = repeats.remove_repeats(spark, frame_of(spark, rows)).collect()
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in found} == without_repeats(dict(rows))
    # of a half that only one other document has, no more bytes are sent than its strings cover
    assert [repeats.asked_bytes(100, s) for s in (1, 2, 3)] == [(70, 135), (85, 150), (70, 150)]
