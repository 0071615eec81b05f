"""Operators against brute force, reference libraries and round trips, with nulls, empty texts, repeats, extra columns and empty tables."""

import base64
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

pytest.importorskip("tensormill.llm.queries")
from tensormill.llm import archives, forest, induced, pages, pii, quality, rank_queue, repeats, splitting, token_counts, toxicity, winnowing
from tensormill.llm.queries import tokenizer_path

DOCS = "doc_id long, text string, lang string, kept boolean, id int"


def documents(spark, texts):
    return spark.createDataFrame([(i, t, "en", False, 1) for i, t in texts], DOCS).repartition(3)


def prose(rng, n, words=("the", "of", "and", "ring", "heath", "stone", "Lake", "über", "7th")):
    return " ".join(rng.choice(words) + str(rng.randint(0, 40)) for _ in range(n))


def odd_texts():
    rng = random.Random(4)
    base = prose(rng, 90)
    near = base.replace(" ", "  ", 3).replace("ring", "wing", 1)
    shared = prose(rng, 30)
    return [(1, None), (2, ""), (3, base), (4, base), (5, near), (6, " \n\t"), (7, "two words"), (8, "TWO words"), (9, prose(rng, 60) + " " + shared), (10, shared + " " + prose(rng, 60)), (11, "x" * 5000), (12, prose(rng, 4000)), (13, base), (14, "é" * 60 + shared), (15, "a b"), (None, "no id here")]


def test_splitting_is_the_pattern():
    regex = pytest.importorskip("regex")
    from tensormill import _tokenizer_assets

    rng = random.Random(1)
    parts = ["a", "s", "t", "re", "ve", "ll", "d", "m", " ", "  ", "\n", "\t", "'", "'re", "'ll", "1", "²", "é", "!", "中", " "]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randint(0, 300))) for _ in range(300)]
    assert splitting.pieces(texts) == [regex.findall(_tokenizer_assets.PATTERN, t) for t in texts]


def test_token_counts_and_ids_are_those_of_the_libraries(spark):
    import tiktoken
    from tensormill import _tokenizer_assets
    from tokenizers import Tokenizer

    rows = [*odd_texts(), (20, "<|endoftext|> a<|endoftext|>"), (21, "aaaa" * 700 + "=" * 99), (22, "中文🎉 \x00")]
    frame = documents(spark, rows)
    library = Tokenizer.from_file(tokenizer_path("byte_bpe_50k.json"))
    expected = {i: (len((t or "").encode()), len(library.encode(t or "", add_special_tokens=False).ids)) for i, t in rows}
    got = token_counts.token_counts(frame, tokenizer_path("byte_bpe_50k.json"), 512).collect()
    assert {r.doc_id: (r.n_bytes, r.n_tokens) for r in got} == expected
    assert all(r.over_limit == (r.n_tokens > 512) for r in got)
    path = tokenizer_path("byte_bpe_multi_50k.tiktoken")
    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    encoded = rank_queue.encode_documents(frame, path)
    assert {r.doc_id: r.ids for r in encoded.collect()} == {i: own.encode_ordinary(t or "") for i, t in rows}
    assert {r.doc_id: bytes(r.data) for r in rank_queue.decode_documents(encoded, path).collect()} == {i: (t or "").encode() for i, t in rows}
    assert token_counts.token_counts(frame.limit(0), tokenizer_path("byte_bpe_50k.json"), 512).count() == 0


def test_archives_resolve_revisits(spark):
    rows = [(1, "http://a/1", "x"), (2, "http://a/\r\n2", "x"), (3, None, None), (4, "u", ""), (5, "u", "WARC/1.1\r\n\r\nContent-Length: 3\r\n\r\n"), (6, "u", "é"), (7, "u", "x")]
    frame = spark.createDataFrame([(*r, 9) for r in rows], "page_id long, url string, html string, digest int")
    got = {r.page_id: r for r in archives.deduplicated_archives(spark, frame, F.col("html")).collect()}
    assert {i: r.refers_to for i, r in got.items()} == {1: 7, 2: 7, 3: 4, 4: None, 5: None, 6: None, 7: None}
    for i, _, html in rows:
        data = (html or "").encode()
        assert got[i].payload_bytes == len(data)
        assert got[i].payload_digest == base64.b32encode(hashlib.sha1(data).digest()).decode()
        assert got[i].intact
    assert archives.deduplicated_archives(spark, frame.limit(0), F.col("html")).count() == 0


def brute_hits(text, items, window=10):
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    w, hit, found = words(text), set(), set()
    for item, t in items:
        v = words(t)
        n = min(window, len(v))
        for s in range(len(v) - n + 1 if n else 0):
            for p in range(len(w) - n + 1):
                if w[p : p + n] == v[s : s + n]:
                    hit |= set(range(p, p + n))
                    found.add(str(item))
    return len(w), len(hit), sorted(found)


def test_winnowing_finds_every_window(spark):
    rng = random.Random(8)
    rows = odd_texts()
    words = rows[8][1].split()
    items = [(1, " ".join(words[5:25])), (2, " ".join(words[30:44]).upper()), (3, None), (4, ""), (5, "stone7 of9"), (6, "two"), (7, prose(rng, 12)), (11, "...")]
    bench = spark.createDataFrame([(*i, 0) for i in items], "item_id long, text string, words int")
    got = {r.doc_id: (r.n_words, r.n_hit, list(r["items"])) for r in winnowing.decontaminate(spark, documents(spark, rows), bench).collect()}
    assert got == {i: brute_hits(t, items) for i, t in rows}
    assert all(r.n_hit == 0 for r in winnowing.decontaminate(spark, documents(spark, rows), bench.limit(0)).collect())


def test_forest_finds_the_components(spark):
    rng = random.Random(5)
    rows = odd_texts()
    for g in range(6):
        base = prose(rng, 120).split()
        for c in range(12):
            copy = list(base)
            for _ in range(rng.randint(0, 5)):
                copy[rng.randrange(len(copy))] = "edit%d" % rng.randint(0, 9)
            rows.append((100 * (g + 1) + c, " ".join(copy)))
    hashes = forest.WordHashes()
    sets = {i: set(forest.shingle_set(t or "", hashes, 3).tolist()) for i, t in rows if i is not None}
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    got = forest.near_duplicates(spark, documents(spark, rows)).collect()
    assert {r.doc_id: r.component_id for r in got if r.doc_id is not None} == {i: root(i) for i in sets}
    assert {r.doc_id: r.n_shingles for r in got if r.doc_id is not None} == {i: len(s) for i, s in sets.items()}
    assert len(got) == len(rows)


def test_forest_searches_crowded_regions_to_the_end(spark):
    # 136 variants of one template are 0.83 to 0.847 similar, 17 pairs of them that share an edit 0.86
    rows = []
    for slope in range(8):
        for start in range(17):
            words = [f"word{i}" for i in range(400)]
            for x in range(6):
                shared = x == 0 and slope < 2
                words[3 * (17 * x + (slope * x + start) % 17) + 20] = f"edit{start}" if shared else f"edit{slope}-{start}-{x}"
            rows.append((17 * slope + start, " ".join(words)))
    got = {r.doc_id: r.component_id for r in forest.near_duplicates(spark, documents(spark, rows)).collect()}
    assert got == {i: i - 17 if 17 <= i < 34 else i for i, _ in rows}


def test_pipeline_links_a_copy_with_one_replaced_block(spark):
    import corpus_pipeline

    rng = random.Random(9)
    base = [f"{rng.choice('abcdef')}{rng.randrange(10**9)}" for _ in range(1000)]
    # 0.816 of the five-word shingles, 0.820 of the three-word ones
    copy = [*base[:300], *(f"new{i}" for i in range(97)), *base[397:]]
    rows = [(1, " ".join(base)), (2, " ".join(copy)), (3, " ".join(base[::-1])), (4, None)]
    frame = spark.createDataFrame([(i, t, "en", "web", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    assert sorted(r.doc_id for r in corpus_pipeline.one_of_each_group(spark, frame, "").collect()) == [1, 3, 4]
    assert (forest.least_depth(85), forest.least_depth(80)) == (3, 2)


def test_suffix_array():
    rng = np.random.default_rng(2)
    for turn in range(150):
        k = int(rng.integers(1, 5))
        s = rng.integers(1, k + 1, int(rng.integers(1, 50)))
        s = np.r_[np.tile(s, 1 + turn % 3), 0]
        assert induced.suffix_array(s, k + 1).tolist() == sorted(range(len(s)), key=lambda i: s[i:].tolist())


def test_repeats_against_brute_force(spark):
    rows = [r for r in odd_texts() if r[0] is not None]
    rows += [(30, rows[8][1][100:260]), (31, "y" * 49), (32, "y" * 49), (33, "z" * 50), (34, "z" * 51), (35, rows[9][1][:49] + "#" + rows[9][1][:50])]
    seen, expected = {}, {}
    for i, t in sorted(rows):
        data = (t or "").encode()
        gone = bytearray(len(data))
        for s in range(len(data) - 49):
            if seen.get(data[s : s + 50], i) < i:
                gone[s : s + 50] = b"\1" * 50
        for s in range(len(data) - 49):
            seen.setdefault(data[s : s + 50], i)
        left = bytes(b for b, g in zip(data, gone, strict=True) if not g)
        runs = len(re.findall(b"\1+", bytes(gone)))
        expected[i] = (len(data), sum(gone), runs, hashlib.sha256(left).hexdigest())
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.remove_repeats(spark, documents(spark, rows)).collect()}
    assert got == expected
    assert repeats.remove_repeats(spark, documents(spark, rows).limit(0)).count() == 0


def test_personal_data_base_spans(spark):
    text = "Mail a.b@c-d.example.org, x@y z@@w.v.; ip 10.0.0.255 and 256.1.1.1; card 4111 1111 1111 1111 or 4111111111111112; call +1 (672) 555-0196."
    spans, failed = pii.base_spans(text)
    assert [(k, text[a:b]) for k, a, b in spans] == [("email", "a.b@c-d.example.org"), ("ip", "10.0.0.255"), ("card", "4111 1111 1111 1111"), ("phone", "+1 (672) 555-0196")]
    assert [m.span() for m in pii.emails(text)] == [m.span() for m in pii.EMAIL.finditer(text)]
    assert pii.masked(text, spans).count("[") == 4
    rows = [*odd_texts(), *((100 + i, f"é {text} {i}") for i in range(6))]
    got = {r.doc_id: r for r in pii.personal_data(spark, documents(spark, rows), ["doc_id"], mask=True).collect()}
    assert (got[100].n_email, got[100].n_ip, got[100].n_card, got[100].n_phone) == (1, 1, 1, 1)
    assert set(got[100].base.split(",")) <= set(got[100].spans.split(","))
    assert got[1].base == got[2].base == ""


def test_tagger_learns_labelled_spans():
    rng = random.Random(3)
    texts = [f"write to {rng.choice('abc')}{rng.randint(1, 99)}@mail{rng.randint(0, 9)}.example.com or 10.{rng.randint(0, 255)}.3.{rng.randint(0, 255)} in room {rng.randint(1, 99)} today" for _ in range(120)]
    net = pii.fit_tagger(texts[:90])
    known = [pii.base_spans(t) for t in texts[90:]]
    found = pii.added_spans(net, texts[90:], [([], f) for _, f in known])
    hits = sum(s in f for (base, _), f in zip(known, found, strict=True) for s in base)
    assert hits >= 0.6 * sum(len(b) for b, _ in known)
    assert all(not f for f in pii.added_spans(net, texts[90:], known))


def test_quality_measures_and_verdicts(spark):
    table = quality.WordTable(None)
    text = "a b c a b c d\n#x $y\n\nd e\nd e\n"
    words = text.split()
    windows = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    hit = {j for i, w in enumerate(windows) if windows.count(w) > 1 for j in range(i, i + 3)}
    counts, _ = quality.measures(text, table)
    assert counts == (len(words), sum(map(len, words)), 2, 1, len(hit))
    rng = random.Random(1)
    good = [(i, prose(rng, 80)) for i in range(60)]
    bad = [(100 + i, " ".join(w + "***" for w in prose(rng, 80).split())) for i in range(60)]
    labels = spark.createDataFrame([(i, 1) for i, _ in good[:45]] + [(i, 0) for i, _ in bad[:45]], "doc_id long, quality int")
    got = {r.doc_id: r for r in quality.quality_verdicts(spark, documents(spark, [*good, *bad, (1001, None), (1002, "")]), labels).collect()}
    assert all(got[i].kept for i, _ in good[45:]) or sum(got[i].kept for i, _ in good[45:]) >= 13
    assert not any(got[i].kept for i, _ in bad[45:])
    assert got[1001].base_failed and got[1002].base_failed
    assert quality.quality_verdicts(spark, documents(spark, []), labels).count() == 0


def test_toxicity_on_held_out_rows(spark):
    rng = random.Random(2)
    rows = [(i, prose(rng, rng.randint(20, 120))) for i in range(240)]
    toxic = {i for i, _ in rows if i % 3 == 0}
    rows = [(i, t.replace(" ", " vilething ", 2) if i in toxic else t) for i, t in rows]
    labels = spark.createDataFrame([(i, int(i in toxic)) for i, _ in rows], "doc_id long, toxic int")
    got = toxicity.toxicity_scores(spark, documents(spark, [*rows, (1000, None), (1001, "")]), labels).collect()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got)
    held = [r for r in got if r.held_out and r.doc_id < 1000]
    assert np.mean([r.predicted == (r.doc_id in toxic) for r in held]) > 0.9
    assert all(0 <= r.score <= 1 for r in got)
    assert all(r.predicted == 0 for r in got if r.doc_id >= 1000)


def test_main_text(spark):
    page = "<html><head><title>T</title></head><body><nav><a>Menu</a></nav><div class='ad'>Buy</div><article><h1>A &amp; B</h1><p>One <b>t</b>wo<br>three</p><script>x()</script><form>f</form></article><footer>Foot</footer></body></html>"
    slots = "<body><div id=top>Site name</div><div id=text><p>Body {i} of the page, long enough</p></div><div id=low>Same words on all pages</div></body>"
    rows = [(1, "http://h/1", page), (2, "http://h/2", None), (3, "http://h/3", ""), *((10 + i, f"http://other/{i}", slots.format(i=i)) for i in range(5)), (20, None, "<p>loose &lt;text")]
    frame = spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, host int")
    got = {r.page_id: r.text for r in pages.extract_main_text(spark, frame).collect()}
    assert got[1] == "A & B One two three"
    assert got[2] == got[3] == ""
    assert got[12] == "Body 2 of the page, long enough"
    assert got[20] == "loose <text"


def test_main_text_leaves_out_what_a_template_repeats_in_the_article(spark):
    page = "<body><article><div class=by>Written for our readers</div><h1>Title {i}</h1><p>Body {i} of the page</p><p>Read on every week, order now</p></article></body>"
    # the article element holds a teaser, the text stands beside it
    beside = "<body><article><p>Our best offers</p></article><div id=story><h1>Title {i}</h1><p>Body {i} of the page, long enough</p></div></body>"
    rows = [*((i, f"http://h/{i}", page.format(i=i)) for i in range(5)), *((10 + i, f"http://g/{i}", beside.format(i=i)) for i in range(5)), (20, "http://f/", page.format(i=20))]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r.page_id: r.text for r in pages.extract_main_text(spark, frame).collect()}
    assert got[3] == "Title 3 Body 3 of the page"
    assert got[13] == "Title 3 Body 3 of the page, long enough"
    assert got[20] == "Written for our readers Title 20 Body 20 of the page Read on every week, order now"


def test_main_text_of_copied_pages(spark):
    page = "<body><div id=top>Site {i}</div><div id=text><p>Body {i} of the page</p><p>More of {i}</p></div></body>"
    rows = [*((i, f"http://h/{i}", page.format(i=max(i, 2))) for i in range(4)), *((10 + i, f"http://g/{i}", page.format(i=i // 9)) for i in range(10))]
    rows += [(30 + i, f"http://f/{i}", page.format(i=min(i, 4)).replace("top>Site", "top>Same <p>Site")) for i in range(10)]
    article = "<body><div>Seen {i} times</div><article><p>Body {j} of the page</p></article></body>"
    rows += [(50 + i, f"http://e/{i}", article.format(i=i, j=max(i, 6))) for i in range(10)]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r.page_id: r.text for r in pages.extract_main_text(spark, frame).collect()}
    assert got[50] == "Body 6 of the page"
    assert got[0] == got[2] == "Site 2 Body 2 of the page More of 2"
    assert got[10] == "Site 0 Body 0 of the page More of 0"
    assert got[31] == "Body 1 of the page More of 1"
    assert got[39] == "Body 4 of the page More of 4"


def test_components_in_one_task_and_in_rounds(spark, monkeypatch):
    from tensormill.llm import common

    rng = np.random.default_rng(3)
    chain = rng.permutation(60)  # a long chain in random order, and a star
    edges = [*zip(chain[:-1].tolist(), chain[1:].tolist(), strict=True), *((1000, 1000 + k) for k in range(1, 50)), (3001, 3000), (3001, 3000)]
    nodes = spark.createDataFrame([(n,) for n in [*range(60), *range(1000, 1050), 3000, 3001, 4000]], "node long")
    kept = common.Kept(spark)
    frame = kept.put(spark.createDataFrame(edges, "a long, b long"), "written")  # whose size is known
    expected = {n: 0 if n < 60 else 1000 if n < 3000 else 3000 if n < 4000 else n for n in [r.node for r in nodes.collect()]}
    for most in (common.TASK_EDGES, 0):
        monkeypatch.setattr(common, "TASK_EDGES", most)
        found = common.components(kept, nodes, frame, f"most-{most}")
        assert {r.node: r.component for r in found.collect()} == expected
        # few edges take no rounds
        assert most == 0 or [x for x in kept.paths if x.startswith(f"most-{most}")] == [f"most-{most}-0"]
