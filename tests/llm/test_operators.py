import base64
import hashlib
import io
import sys
import zipfile

import brute
import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
import pytest
from pyspark.sql import functions as F

from paircover.llm import bwt_dedup, chat_snapshots, decontaminate, line_align, nbest_pieces, partenum, pii_disclosure, quality_list, url_filter, zip_warc
from paircover.llm.components import components
from paircover.llm.entries import URL_RULES


# 1 ------------------------------------------------------------------------------

def _items():
    rng = np.random.default_rng(3)
    words = [f"w{k}" for k in range(400)]
    return [(k, " ".join(rng.choice(words, int(rng.integers(4, 50))))) for k in range(12)] + [(90, ""), (91, None)]


def _leaky(items, rng):
    docs = []
    for n, (i, t) in enumerate(items * 3):
        w = (t or "none").split()
        for _ in range(int(rng.integers(0, int(0.2 * len(w)) + 1))):
            at, kind = int(rng.integers(len(w))), int(rng.integers(3))
            w[at : at + (kind != 2)] = [f"z{rng.integers(10**6)}"] if kind else []
            w = w or ["z"]
        docs.append((n, " ".join([f"p{rng.integers(500)}" for _ in range(20)] + w + [f"q{rng.integers(500)}" for _ in range(20)])))
    return [*docs, (500, None), (501, ""), (501, "w1 w2")]


def test_decontamination_finds_what_brute_force_finds(spark, make):
    items, docs = _items(), _leaky(_items(), np.random.default_rng(8))
    want = {}
    for d, t in docs:
        s = decontaminate.word_sequence(t or "").tolist()
        for i, x in items:
            w = decontaminate.word_sequence(x or "").tolist()
            if w and s and (e := decontaminate.least_edits(w, s)[0]) <= int(0.2 * len(w) + 1e-9):
                want[d, i] = e
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {(r.doc_id, r.item_id): r.edits for r in decontaminate.find_leaks(make(docs), bench).collect()}
    assert set(got) <= set(want) and len(got) >= 0.95 * len(want) and all(want[k] == v for k, v in got.items())
    blocks = {(r.doc_id, r.item_id) for r in decontaminate.find_leaks(make(docs), bench, block_items=5).collect()}
    assert len(blocks) >= 0.95 * len(want)
    clean = decontaminate.clean(make(docs), decontaminate.find_leaks(make(docs), bench))
    assert {r.doc_id for r in clean.collect()} == {d for d, _ in docs} - {d for d, _ in got}


@pytest.mark.parametrize("n", [60, 300, 1000])
def test_recall_holds_for_long_items(n):
    rng = np.random.default_rng(n)
    items = decontaminate.Items([(k, " ".join(f"i{k}w{j}" for j in range(n))) for k in range(20)])
    texts = []
    for k in range(20):
        w = [f"i{k}w{j}" for j in range(n)]
        for _ in range(int(0.2 * n)):
            at, kind = int(rng.integers(len(w))), int(rng.integers(3))
            w[at : at + (kind != 2)] = [f"z{rng.integers(10**6)}"] if kind else []
        texts.append(" ".join([f"p{rng.integers(500)}" for _ in range(40)] + w + [f"q{rng.integers(500)}" for _ in range(40)]))
    found = items.search(texts)
    assert len({f[0] for f in found if f[0] == f[1]}) >= 19 and all(f[2] <= int(0.2 * n) and f[3] == n for f in found)


def test_edit_distance_by_bits():
    rng = np.random.default_rng(1)
    for _ in range(60):
        a, b = rng.integers(0, 4, int(rng.integers(1, 9))).tolist(), rng.integers(0, 4, int(rng.integers(0, 14))).tolist()
        row = [0] * (len(b) + 1)
        for x in a:
            new = [row[0] + 1]
            for j, y in enumerate(b, 1):
                new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
            row = new
        assert decontaminate.least_edits(a, b)[0] == min(row)
        edits, first, last = decontaminate.match(a, b)
        assert edits == min(row) and -1 <= first - 1 <= last < max(len(b), 1)


def test_empty_inputs_give_no_leaks(spark, make):
    bench = spark.createDataFrame([], "item_id long, text string")
    assert not decontaminate.find_leaks(make([(1, "a b c")]), bench).collect()
    assert not decontaminate.find_leaks(make([]), spark.createDataFrame([(1, "a b c")], "item_id long, text string")).collect()


# 2 ------------------------------------------------------------------------------

def test_repeats_by_interval_expansion():
    rng = np.random.default_rng(1)
    for t in range(120):
        n = int(rng.integers(2, 200))
        s = rng.integers(97, 97 + int(rng.integers(1, 4)), n).astype(np.uint8)
        s = np.concatenate([s, [255], s[n // 3 :], [255]]).astype(np.uint8) if t % 3 == 0 else s
        n, w = len(s), int(rng.integers(1, min(len(s), 40) + 1))
        ring = np.concatenate([s] * 3).tobytes()
        every = [ring[i : i + w] for i in range(n)]
        assert (bwt_dedup.repeats(s, w) == np.array([every.count(x) > 1 for x in every])).all()


@pytest.mark.parametrize("crowd", [128, 1])
def test_long_repeats_against_brute_force(make, corpus, crowd):
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in bwt_dedup.remove_repeats(make(corpus), crowd=crowd).collect()}
    assert got == brute.long_repeats(corpus)


def test_short_repeats_and_equal_rows(make):
    rows = [(1, "x" * 30 + "common passage here" + "y" * 9), (2, "common passage here"), (2, "common passage here"), (None, "abc"), (3, "")]
    got = sorted((r.doc_id or 0, r.n_bytes, r.n_removed) for r in bwt_dedup.remove_repeats(make(rows), width=12, gram=5).collect())
    assert got == [(0, 3, 0), (1, 58, 49), (2, 19, 19), (2, 19, 19), (3, 0, 0)]
    assert not bwt_dedup.remove_repeats(make([])).collect()


# 3 ------------------------------------------------------------------------------

def test_statistics_against_brute_force(make, corpus):
    got = {r.doc_id: tuple(r)[1:6] for r in quality_list.document_stats(make(corpus)).collect()}
    assert got == {i: brute.quality(t) for i, t in corpus}


def test_rules_are_learned_and_emitted(spark, make):
    rng = np.random.default_rng(2)
    good = [(k, " ".join(f"word{rng.integers(900)}" for _ in range(60))) for k in range(150)]
    bad = [(k, " ".join(f"word{rng.integers(900)}###" for _ in range(60))) for k in range(150, 260)]
    labels = spark.createDataFrame([(i, int(i < 150), "x") for i in range(0, 260, 2)], "doc_id long, quality int, text string")
    judged = quality_list.judge(make(good + bad), labels).select("doc_id", "kept").collect()
    assert sum(r.kept != (r.doc_id < 150) for r in judged) <= 5
    kept = quality_list.filter_documents(make(good + bad), labels)
    assert kept.columns == ["doc_id", "text", "lang", "sets", "k"] and 145 <= kept.count() <= 155
    none = labels.limit(0)
    assert quality_list.judge(make([(1, None), (2, "a " * 30)]), none).where("kept").count() == 0
    assert quality_list.judge(make([]), labels).count() == 0


# 4 ------------------------------------------------------------------------------

PII_ROWS = [
    (1, "mail a.b@c.de, a@b.c@d.e x@y._z@q.r 1.2.3.4 999.1.1.1 1.2.3.4.5.6.7.8"), (2, "card 4111 1111 1111 1111 and 4111-1111-1111-1112; +49 (30) 1234567 +1"),
    (3, None), (4, ""), (5, "+1 555 123 4567 4111111111111111 é\U0001f600 z@z.zz"), (5, "+1 555 123 4567 4111111111111111 é\U0001f600 z@z.zz"), (None, "q@q.q"), (6, "a" * 40000 + "@b.c" + ".d" * 5000 + " 1" * 3000),
]


def test_pattern_spans_against_brute_force(make):
    got = sorted(((r.doc_id or 0), tuple(r)[1:6]) for r in pii_disclosure.digest(pii_disclosure.find(make(PII_ROWS))).collect())
    assert got == sorted(((i or 0), brute.pii(t)[0]) for i, t in PII_ROWS)


def test_cards_with_every_digit_parted(make):
    rows = [(1, "pay 4 1 1 1 1 1 1 1 1 1 1 1 1 1 1 1 now"), (2, "4-1-1-1-1-1-1-1-1-1-1-1-1-1-1-1"), (3, "4 1 1 1 1 1 1 1 1 1 1 1 1 1 1 2"), (4, "4 1-1 11 1-11 1 1 1 1 1 1 11")]
    got = sorted(tuple(r)[:6] for r in pii_disclosure.digest(pii_disclosure.find(make(rows))).collect())
    assert got == [(i, *brute.pii(t)[0]) for i, t in rows] and [r[3] for r in got] == [1, 1, 0, 1]


def test_disclosing_terms_and_sanitising(make):
    rows = [(k, f"Zorgon wrote from z@corp.example today\nthe other line {k}") for k in range(5)]
    rows += [(10 + k, f"today the weather number {k} is other") for k in range(40)]
    found = pii_disclosure.find(make(rows), threshold=0.9, support=3)
    spans = {r.doc_id: r.spans for r in pii_disclosure.digest(found).collect()}
    assert spans[0] == "term:0:6,term:7:12,term:13:17,email:18:32" and spans[10] == ""
    clean = {r.doc_id: r.clean_text for r in pii_disclosure.sanitise(make(rows), found).collect()}
    assert clean[0] == "[TERM] [TERM] [TERM] [EMAIL] today\nthe other line 0" and clean[10] == rows[5][1]
    assert not pii_disclosure.find(make([])).collect()


def test_disclosing_terms_over_whole_documents(make):
    rows = [(k, f"Zorgon wrote from z@corp.example today\nthe other line {k}") for k in range(5)] + [(5, "Zorgon went\nto z@corp.example")] * 2
    rows += [(10 + k, f"today the weather number {k} is other") for k in range(40)]
    for support, more in ((1, True), (3, True), (6, False)):
        found = pii_disclosure.find(make(rows), threshold=0.8, support=support, context="document")
        spans = {r.doc_id: r.spans.split(",") for r in pii_disclosure.digest(found).collect()}
        assert ("term:49:53" in spans[0]) == more and "term:0:6" in spans[0] and spans[10] == [""]
        assert {"term:0:6", "email:15:29"} <= set(spans[5]) and ("term:7:11" in spans[5]) == (support == 1)


def test_base_spans_of_random_strings(make):
    rng = np.random.default_rng(12)
    alphabet = list("0123456789012345678901234567890 -.+@()ab")
    rows = [(k, "".join(rng.choice(alphabet, int(rng.integers(0, 60))))) for k in range(3000)]
    cards = ["4111111111111111", "378282246310005", "30569309025904"]
    for k in range(600):
        card = rng.choice(cards)
        rows.append((10_000 + k, "".join(c + str(rng.choice(["", " ", "-"])) for c in card) + str(rng.choice(["", "x", "1", " 2"]))))
    got = {r.doc_id: (tuple(r)[1:6], r.spans) for r in pii_disclosure.digest(pii_disclosure.find(make(rows), support=10**6)).collect()}
    want = {i: brute.pii(t) for i, t in rows}
    assert got == want and sum(w[0][2] for w in want.values()) > 300


def test_many_matches_in_one_text(make):
    text = " ".join(f"a{k}@b.example 10.0.{k % 256}.1 Zürich" for k in range(1500))
    found = pii_disclosure.digest(pii_disclosure.find(make([(1, text), (2, "é\U0001f600 a@b.example"), (3, None)]), support=1, context="document"))
    got = {r.doc_id: (tuple(r)[1:6], r.spans) for r in found.collect()}
    for i, t in ((1, text), (2, "é\U0001f600 a@b.example"), (3, None)):
        counts, spans = brute.pii(t)
        assert got[i][0] == counts and set(filter(None, spans.split(","))) <= set(got[i][1].split(","))


# 5 ------------------------------------------------------------------------------

def _pages(spark, rows):
    return spark.createDataFrame([(i, u, h, "x") for i, u, h in rows], "page_id long, url string, html string, keeper string")


def test_warc_round_trip(spark):
    rows = [(1, "http://a/", "same"), (2, "http://b/\n", "same"), (3, None, None), (4, "u", ""), (5, "u", "é" * 5000), (6, "v", "same")]
    got = {r.page_id: tuple(r)[1:] for r in zip_warc.round_trip(spark, _pages(spark, rows)).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to").collect()}
    for i, _, h in rows:
        data = (h or "").encode()
        last = max(j for j, _, g in rows if (g or "") == (h or ""))
        assert got[i] == (len(data), base64.b32encode(hashlib.sha1(data).digest()).decode(), "response" if last == i else "revisit", None if last == i else last)
    few = zip_warc.round_trip(spark, _pages(spark, rows), least=5, package_bytes=100)
    assert {r.page_id: r.record_type for r in few.collect()} == {i: "response" for i, _, _ in rows}
    assert not zip_warc.round_trip(spark, _pages(spark, [])).collect()


@pytest.mark.parametrize("zip64", [False, True])
def test_packages_are_zip_files(tmp_path, zip64):
    records = [zip_warc.warc_record("response", k, "u", bytes([k]) * k, "D") for k in range(50)]
    out = io.BytesIO()
    w = zip_warc.PackageWriter(out, zip64)
    first = w.member("data.warc.gz", records)
    w.member("index.cdx", [b"0 0 1 response\n"])
    w.close()
    (tmp_path / "p.zip").write_bytes(out.getvalue())
    with zipfile.ZipFile(tmp_path / "p.zip") as z:
        assert z.testzip() is None and z.read("data.warc.gz") == b"".join(records)
    with pafs.LocalFileSystem().open_input_file(str(tmp_path / "p.zip")) as f:
        spots = zip_warc.members(f, f.size())
        assert spots["data.warc.gz"] == (first, sum(map(len, records)))
        assert list(zip_warc.range_read(f, [(first, len(records[0]))])) == records[:1]


# 6 ------------------------------------------------------------------------------

def test_snapshots_collapse(spark):
    rows = [(1, 0, "user", "a"), (2, 0, "user", "a"), (2, 1, "assistant", "b"), (3, 0, "user", "a"), (3, 1, "assistant", "b"), (4, 0, "user", "c"), (5, 0, None, None), (6, 0, "user", ""), (None, 0, "user", "x <|im_end|>")]
    chats = spark.createDataFrame([(*r, "z") for r in rows], "conv_id long, turn long, role string, text string, n string")
    got = {r.conv_id: (r.n_turns, r.n_copies, r.rendered) for r in chat_snapshots.format_chats(chats).collect()}
    assert set(got) == {2, 4, 5, 6, None} and got[2][:2] == (2, 2)
    assert got[2][2] == "<|im_start|>user\na<|im_end|>\n<|im_start|>assistant\nb<|im_end|>\n"
    assert got[None][2].count("<|im_end|>") == 1
    assert not chat_snapshots.format_chats(chats.limit(0)).collect()


# 7 ------------------------------------------------------------------------------

def test_url_rules_and_model(spark):
    urls = ["http://a.Example.com/en/7x?q", "http://a.com/en/9", "x://net/de/1#z", "https://EXAMPLE.net/de/8", "nothing", None, "http://b.org/es/", "http://com/en", "ftp://é.org/es/?", "http://xcom/en/"]
    pages = spark.createDataFrame([(k, u, 1) for k, u in enumerate(urls)], "page_id long, url string, host int")
    got = {r.page_id: (r.host, r.path, r.rule) for r in url_filter.judge(pages, URL_RULES).collect()}
    assert got == {0: ("a.example.com", "/en/7x", "example.com/en/7"), 1: ("a.com", "/en/9", "com/en/"), 2: ("net", "/de/1", "net/de/"), 3: ("example.net", "/de/8", "example.net/de/8"), 4: ("", "", None), 5: ("", "", None), 6: ("b.org", "/es/", "org/es/"), 7: ("com", "/en", None), 8: ("é.org", "/es/", "org/es/"), 9: ("xcom", "/en/", None)}
    rules = spark.createDataFrame(list(URL_RULES), "action string, host string, path string")
    parts = url_filter.judge(pages, URL_RULES).select("page_id", "host", "path")
    assert {r.page_id: r.rule for r in url_filter.match_rule_table(parts, rules).collect()} == {k: v[2] for k, v in got.items()}
    assert not url_filter.judge(pages.limit(0), URL_RULES).collect()


def test_url_rules_judge_by_the_word_of_the_contract(spark):
    words = {"http://a.com/en/9": "block", "http://example.com/en/7": "allow", "http://www.casino.net/de/1": "allow", "http://net/de/8": "allow", "http://example.net/de/8": "block", "http://a.example.net/de/80": "block", "http://wiki.org/es/": "block"}
    pages = spark.createDataFrame(list(enumerate(words)), "page_id long, url string")
    assert {r.page_id: r.verdict for r in url_filter.judge(pages, URL_RULES).collect()} == dict(enumerate(words.values()))
    assert set(URL_RULES) == {("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/")}


def test_labelled_urls_teach_words_not_rules(spark):
    urls = url_filter.labelled_urls()
    assert abs(sum(b for _, b in urls) * 2 - len(urls)) <= 1 and len({u for u, _ in urls}) > 0.9 * len(urls)
    split = lambda u: u.split("://")[1].replace("/", " /", 1).encode()
    train, held = [u for k, u in enumerate(urls) if k % 10 > 1], [u for k, u in enumerate(urls) if k % 10 <= 1]
    weights = url_filter.fit([split(u) for u, _ in train], np.array([b for _, b in train]))
    rows, buckets = url_filter.gram_rows([split(u) for u, _ in held])
    z = np.bincount(rows, weights[buckets], len(held)) / np.sqrt(np.bincount(rows, minlength=len(held))) + weights[-1]
    assert ((z > 0) == np.array([b for _, b in held])).mean() > 0.95
    pages = spark.createDataFrame([(1, "https://casino-bet.info/x"), (2, "https://wiki.school.info/x"), (3, "http://ads-track.info/en/7")], "page_id long, url string")
    assert {r.page_id: r.verdict for r in url_filter.judge(pages, URL_RULES).collect()} == {1: "block", 2: "allow", 3: "block"}


def test_url_rules_against_plain_matching(spark):
    rng = np.random.default_rng(4)
    part = lambda: ".".join(rng.choice(["a", "b", "example", "COM", "net", "org"], int(rng.integers(1, 4))))
    urls = [f"http://{part()}{rng.choice(['', '/', '/en/', '/en/7', '/de/8x', '?q', '#z/en/'])}" for _ in range(300)]
    rules = [("block", "com", "/en/"), ("allow", "a.com", "/en/7"), ("block", "net", ""), ("allow", "b.net", "/de/8"), ("block", "example.com", "/en/"), ("allow", "org", "/e"), ("block", "b.org", "/")]
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), rules).collect()}
    for k, u in enumerate(urls):
        rest = u.split("://", 1)[1]
        cut = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
        host = rest[:cut].lower()
        path = rest[cut:]
        path = path[: min([path.find(c) for c in "?#" if c in path], default=len(path))]
        fit = [(len(h + p), h + p, a) for a, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        assert got[k][:3] == (host, path, max(fit)[1] if fit else None)
        assert not fit or got[k][3] == max(fit)[2]


def test_url_model_generalises():
    rng = np.random.default_rng(5)
    bad, good = ["casino", "pills", "win"], ["news", "docs", "blog"]
    make = lambda words: f"{rng.choice(words)}{rng.integers(99)}.site /{rng.choice(words)}/{rng.integers(999)}".encode()
    train = [(make(bad), 1) for _ in range(150)] + [(make(good), 0) for _ in range(150)]
    weights = url_filter.fit([t for t, _ in train], np.array([y for _, y in train]))
    test = [(make(bad), 1) for _ in range(60)] + [(make(good), 0) for _ in range(60)]
    rows, buckets = url_filter.gram_rows([t for t, _ in test])
    z = np.bincount(rows, weights[buckets], len(test)) / np.sqrt(np.bincount(rows, minlength=len(test))) + weights[-1]
    assert ((z > 0) == np.array([y for _, y in test])).mean() > 0.95
    assert url_filter.fit([b"a"], np.array([1])) is None


# 8 ------------------------------------------------------------------------------

def test_components_of_links(spark):
    links = spark.createDataFrame([(k, k + 1) for k in range(40)] + [(100, 102), (102, 101), (5, 5)], "a long, b long")
    got = {r.node: r.label for r in components(links).collect()}
    assert got == {k: 0 for k in range(41)} | {100: 100, 101: 100, 102: 100}


def test_jaccard_components_against_brute_force(make, corpus):
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in partenum.link_components(make(corpus)).collect()}
    assert got == brute.jaccard_components(corpus)
    assert not partenum.link_components(make([])).collect()
    same = partenum.link_components(make([(3, "a b c d e"), (3, "a b c d e"), (2, "A b c d e"), (None, "q"), (None, None)])).collect()
    assert sorted((r.doc_id or 0, r.component_id or 0) for r in same) == [(0, 0), (0, 0), (2, 2), (3, 2), (3, 2)]


def test_signatures_never_miss_a_similar_pair():
    rng = np.random.default_rng(6)
    for per in (80, 85, 95):
        bands = partenum.Bands(per)
        for _ in range(400):
            n = int(rng.integers(1, 120))
            a = np.unique(rng.integers(1, 1 << 63, n).astype(np.uint64))
            cut, more = int(rng.integers(0, max(1, n // 6) + 1)), int(rng.integers(0, max(1, n // 6) + 1))
            b = np.unique(np.concatenate([a[cut:], rng.integers(1, 1 << 63, more).astype(np.uint64)]))
            common = len(np.intersect1d(a, b))
            if len(b) and 100 * common >= per * (len(a) + len(b) - common):
                assert np.isin(partenum.signatures(a, bands), partenum.signatures(b, bands)).any()
            x, y = (np.frombuffer(partenum.sketch(s), np.uint8).astype(int) for s in (a, b))
            assert np.abs(x - y).sum() <= len(a) + len(b) - 2 * common
            fine = partenum.least_difference(*(partenum.sketch(s, partenum.fine_bins(len(s))) for s in (a, b)))
            assert fine <= len(a) + len(b) - 2 * common


def test_signatures_of_different_sets_differ():
    """Sets of all sizes without a common shingle share no signature, whatever ranges they leave empty; near ones of all sizes do."""
    rng = np.random.default_rng(9)
    bands, senders = partenum.Bands(80), {}
    for c in range(3000):
        a = rng.integers(1, 1 << 63, 20 + c % 400).astype(np.uint64) * np.uint64(2)
        sent = partenum.signatures(np.unique(a), bands)
        for sig in sent.tolist():
            senders.setdefault(sig, set()).add(c)
        b = np.unique(np.concatenate([a[len(a) // 10 :], a[: len(a) // 10] + np.uint64(1)]))
        if 100 * len(np.intersect1d(a, b)) >= 80 * len(np.union1d(a, b)):
            assert np.isin(sent, partenum.signatures(b, bands)).any()
    assert max(map(len, senders.values())) == 1


def test_fine_sketches_of_different_sizes():
    rng = np.random.default_rng(7)
    for n, more in ((1000, 60), (40_000, 5000), (300, 300), (5, 0)):
        a = np.unique(rng.integers(1, 1 << 63, n).astype(np.uint64))
        b = np.unique(np.concatenate([a[more // 2 :], rng.integers(1, 1 << 63, more).astype(np.uint64)]))
        differ = len(a) + len(b) - 2 * len(np.intersect1d(a, b))
        x, y = (partenum.sketch(s, partenum.fine_bins(len(s))) for s in (a, b))
        assert partenum.least_difference(x, y) <= differ and partenum.least_difference(x, x) == 0
        assert partenum.least_difference(x, y) >= differ * 0.6 or n > 16_384


@pytest.mark.parametrize("exact", [False, True])
def test_large_groups_are_compared_many_pairs_at_once(exact):
    """600 members that share a signature: the same clusters as by all pairs, in fewer steps than ten a member."""
    rng = np.random.default_rng(8)
    own = [rng.integers(0, 2**63, 90, dtype=np.uint64) for _ in range(560)]
    sets = [np.unique(s) for s in [*own, *(np.concatenate([s[:88], rng.integers(0, 2**63, 2, dtype=np.uint64)]) for s in own[:40])]]
    rows = {"sig": [5] * 600, "low": [0] * 600, "high": [0] * 600, "own": pa.array([0] * 600, pa.int32()), "c": range(1000, 1600), "l": range(1000, 1600), "n": [len(s) for s in sets], "sketch": [partenum.sketch(s) for s in sets], "hashes": [s.tobytes() for s in sets]}

    class Dealt:
        def mapInArrow(self, run, schema):
            self.run = run
            return self

        def distinct(self):
            return self

    batch, steps, dealt = pa.RecordBatch.from_pydict(rows), [0], Dealt()
    partenum._grouped(dealt, "sig", 80, exact)

    def count(frame, event, arg):
        steps[0] += event == "c_call"

    sys.setprofile(count)
    try:
        out = list(dealt.run(iter([batch.slice(0, 250), batch.slice(250)])))
    finally:
        sys.setprofile(None)
    assert {p for b in out for p in zip(*b.to_pydict().values(), strict=True)} == {(1000 + k, 1560 + k) for k in range(40)}
    assert steps[0] < 6000


# 9 ------------------------------------------------------------------------------

def test_patience_alignment():
    assert line_align.patience([1, 2, 3, 4], [9, 2, 3, 8, 4]) == [(1, 1, 2), (3, 4, 1)]
    assert line_align.patience([1, 1, 2], [1, 1, 2]) == [(0, 0, 3)]
    assert line_align.patience([], [1]) == []
    rng = np.random.default_rng(0)
    for _ in range(200):
        a, b = rng.integers(0, 6, int(rng.integers(0, 12))).tolist(), rng.integers(0, 6, int(rng.integers(0, 12))).tolist()
        runs = line_align.patience(a, b)
        flat = [(i + k, j + k) for i, j, n in runs for k in range(n)]
        assert all(a[i] == b[j] for i, j in flat) and all(p[0] < q[0] and p[1] < q[1] for p, q in zip(flat, flat[1:], strict=False))


def test_aligned_blocks_leave_the_later_document(make):
    block = "\n".join(f"shared line number {k} with some words" for k in range(3))
    rows = [(1, f"first own\n{block}\nend one"), (2, f"second own\n{block}\nend two"), (3, block), (4, "tiny\nshared"), (5, "tiny\nother"), (6, None), (7, ""), (None, block), (8, block), (8, block)]
    out = line_align.dedup_lines(make(rows))
    assert out.columns == ["doc_id", "text", "lang", "sets", "k", "n_lines", "n_removed", "n_words_left"]
    got = {(r.doc_id, r.text, r.n_removed) for r in out.collect()}
    assert got == {(1, rows[0][1], 0), (2, "second own\nend two", 3), (3, "", 3), (4, "tiny\nshared", 0), (5, "tiny\nother", 0), (6, "", 0), (7, "", 0), (None, "", 3), (8, "", 3)}
    assert out.count() == len(rows) and not line_align.dedup_lines(make([])).collect()


def test_blocks_of_short_lines_meet_a_document_that_holds_them(make):
    a, b, c = "one two three four five", "six seven eight nine ten", "red green"
    long = "a line of its own that has ten words here"
    rows = [(1, f"{a}\nx1"), (2, f"{b}\nx2"), (3, f"{c}\nx3"), (4, f"o4\n{a}\n\n{b}\nx4"), (5, f"o5\n{a}\n\n{b}\nx5"), (6, long), (7, f"o7\n{long}\n{c}\nx7"), (8, f"o8\n{long}\n{c}\nx8")]
    got = {r.doc_id: r.text for r in line_align.dedup_lines(make(rows)).collect()}
    assert got == dict(rows) | {5: "o5\nx5", 7: f"o7\n{c}\nx7", 8: "o8\nx8"}


def test_every_shared_block_consists_of_keyed_runs():
    rng = np.random.default_rng(3)
    for _ in range(300):
        block = rng.integers(0, 5, int(rng.integers(1, 8)))
        if block.sum() < 10:
            continue
        docs = [np.concatenate([rng.integers(0, 5, 3), block, rng.integers(0, 5, 2)]) for _ in range(2)]
        lines = [np.concatenate([np.arange(3) + 100 * k, np.arange(len(block)) + 1000, np.arange(2) + 50 + 100 * k]) for k in (1, 2)]
        owner, keys, first, size = line_align.run_keys(np.concatenate(lines), np.concatenate(docs), np.array([len(x) for x in docs]), 10)
        assert all(docs[k][x : x + n].sum() >= 10 for k, x, n in zip(owner, first, size, strict=True))
        alone = line_align.run_keys(lines[0][3:-2], block, np.array([len(block)]), 10)[1]
        assert np.isin(alone, keys[owner == 0]).all() and np.isin(alone, keys[owner == 1]).all()


def test_blocks_against_all_pairs(make):
    rng = np.random.default_rng(8)
    for least in (4, 10):
        rows = []
        for k in range(40):
            picked = np.flatnonzero(rng.random(60) < rng.choice([0.2, 0.5, 0.9]))
            rows.append((int(rng.integers(30)), "\n".join(" ".join([f"l{x}"] * int(x % 6 + 1)) for x in picked)))
        rows += [rows[3], (50, rows[5][1]), (None, rows[6][1]), (51, "\n".join(["the same few words"] * 5000)), (52, "\n".join(["the same few words"] * 5000) + "\nmore")]
        got = sorted((r.doc_id if r.doc_id is not None else -1, r.text, r.n_removed) for r in line_align.dedup_lines(make(rows), least).collect())
        assert got == sorted((-1 if i is None else i, kept, gone) for i, kept, gone in brute.line_blocks(rows, least))


def test_own_columns_pass_line_dedup(spark):
    docs = spark.createDataFrame([(1, "x", "a", 5, "g")], "doc_id long, text string, key string, n_lines int, gone string")
    assert line_align.dedup_lines(docs).columns == ["doc_id", "text", "key", "gone", "n_lines", "n_removed", "n_words_left"]


# 10 -----------------------------------------------------------------------------

def _toy():
    pieces = [("▁", 0.0), ("a", -1.0), ("b", -2.0), ("ab", -3.0), ("▁a", -4.0), ("aba", -5.0), ("ba", -6.0), (",", -7.0)]
    return nbest_pieces.model_of([(p, s, "piece") for p, s in pieces] + [(f"<0x{b:02X}>", 0.0, "byte") for b in range(256)])


def _every(model, text):
    if not text:
        return [0]
    out = []
    for j in range(1, len(text) + 1):
        found = model.cost.get(text[:j])
        if found:
            out += [found[1] + c for c in _every(model, text[j:])]
        elif j == 1:
            out += [model.byte_cost * len(text[0].encode()) + c for c in _every(model, text[1:])]
    return out


@pytest.mark.parametrize("n", [1, 2, 5])
def test_nbest_is_exact(n):
    rng, model = np.random.default_rng(n), _toy()
    for _ in range(150):
        text = "".join(rng.choice(list("aaabb ,xé"), int(rng.integers(1, 10))))
        want = sorted(_every(model, "▁" + text.replace(" ", "▁")))[:n]
        found = model.segmentations(text, n)
        assert [-s for s, _ in found] == want and all(model.decode(i) == text for _, i in found)
        assert len({tuple(i) for _, i in found}) == len(found)
        spelt = {k: c for k, c in model.cost.values()} | dict.fromkeys(model.byte_ids, model.byte_cost)
        assert all(-s == sum(spelt[k] for k in i) for s, i in found)


def test_nbest_of_the_real_vocabulary():
    model, rng = nbest_pieces.load(), np.random.default_rng(2)
    spelt = {k: c for k, c in model.cost.values()} | dict.fromkeys(model.byte_ids, model.byte_cost)
    words = ["the", "of", "Zürich", "x9", "naïve,", "in", "ab\n", "\u2581", "tion!", "中", "a", ""]
    for _ in range(40):
        text = " ".join(rng.choice(words, 2))
        plain = nbest_pieces.MARK + text.replace(nbest_pieces.MARK, "\0").replace(" ", nbest_pieces.MARK)
        if "\0" in plain or len(plain) > 14:
            continue
        found = model.segmentations(text, 6)
        assert [-s for s, _ in found] == sorted(_every(model, plain))[:6]
        assert all(-s == sum(spelt[k] for k in i) and model.decode(i) == text for s, i in found)


def test_encoding_in_groups(make, corpus, monkeypatch):
    model = nbest_pieces.load()
    texts = [t or "" for _, t in corpus] + ["", "x" * 300_000, " ".join(f"u{k}" for k in range(3000))]
    whole = pa.RecordBatch.from_pydict(model.encode(texts, 4)).to_pylist()
    monkeypatch.setattr(nbest_pieces, "KEEP_UNITS", 7)
    model.forget()
    assert [pa.RecordBatch.from_pydict(model.encode([t], 4)).to_pylist()[0] for t in texts] == whole
    assert all(r["round_trip"] for r in whole)


def test_encoding_round_trip(make, corpus):
    rows = [*corpus, (900, "tab\tnew\nline \u2581 mark  two  \U0001f600 中文 \x00 end "), (901, " lead")]
    out = nbest_pieces.encode(make(rows)).collect()
    assert len(out) == len(rows) and all(r.round_trip for r in out)
    assert all(r.n_pieces == len(r.ids) and r.nbest_scores == sorted(r.nbest_scores, reverse=True) and r.score == r.nbest_scores[0] for r in out)
    back = {r.doc_id: r.text for r in nbest_pieces.decode(nbest_pieces.encode(make(rows))).collect()}
    assert back == {i: t or "" for i, t in rows}
    assert not nbest_pieces.encode(make([])).collect()
