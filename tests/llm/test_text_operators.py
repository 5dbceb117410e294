"""PII, secrets, BPE, extraction, WARC and decontamination against brute force, with the edge cases of rows."""

import hashlib
import io
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from tierfold.llm import bpe, decontam, extract, pii, secrets, warc

DOCS = "doc_id long, text string"


def docs(spark, texts, extra=False):
    df = spark.createDataFrame(list(enumerate(texts)), DOCS)
    return df.withColumn("rejected", F.lit("x")).withColumn("spans", F.lit(1)) if extra else df


EDGES = [None, "", " ", "a", "word " * 30_000, "same", "same", "é ü 漢字 🙂", "x" * 50_000]


# --- PII ---------------------------------------------------------------------------


def _slow_base(text):
    out = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    digits = lambda s: re.sub(r"[^0-9]", "", s)
    out += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text) if 14 <= len(digits(m[0])) <= 19 and pii.luhn(digits(m[0]))]
    out += [(m.start(), 3, m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 10 <= len(digits(m[0])) <= 15]
    return sorted(out)


def test_pii_base_equals_the_patterns():
    rnd = random.Random(3)
    pieces = ["a.b@c.de", "x@y", "@", "1.2.3.4", "300.1.1.1", "1.2.3.4.5.6.7.8", "4111 1111 1111 1111", "4111-1111-1111-1112", "+1 (555) 010-9999", "+", "12", ".", " ", "-", "é", "%", "+49.30.1234567", "a@b.c%x@d.e"]
    for _ in range(3000):
        text = "".join(rnd.choice(pieces) for _ in range(rnd.randint(1, 12)))
        assert pii.base_spans(text) == _slow_base(text), text


def test_added_personal_data_against_brute_force():
    """Every loose match that meets no base span and no earlier loose one is added if the classifier is sure of it."""
    rnd = random.Random(13)
    loose = ((0, pii._LOOSE_EMAIL), (1, pii._LOOSE_IP), (2, pii._LOOSE_CARD), (3, pii._LOOSE_PHONE))
    pieces = ["joe at mail.com", "ann (at) web dot org", "4539 1488 0343 6467", "4539-1488-0343-6460", "555-010-9999", "(555) 010-9999", "0049 555 010 9999", "fe80:1:2:3:4:5:6:7", "a.b@c.de", "1.2.3.4", "+1 (555) 010-9999", "call", "card:", "tel", "order", "x", ",", "."]
    classifier = pii.SpanClassifier(np.random.default_rng(2).normal(1.0, 2.0, (4, 1 + pii.N_FEATURES)))
    added = 0
    for _ in range(1500):
        text = " ".join(rnd.choice(pieces) for _ in range(rnd.randint(1, 9)))
        base = _slow_base(text)
        taken, want = [], []
        for s, e, k in sorted((m.start(), m.end(), k) for k, p in loose for m in p.finditer(text)):
            if all(e <= b[0] or b[2] <= s for b in base) and all(e <= t[0] or t[1] <= s for t in taken):
                taken.append((s, e))
                bits = pii.votes_and_features(text, s, k, e, False)[1]
                z = classifier.weights[k][0] + sum(classifier.weights[k][1 + i] for i in range(pii.N_FEATURES) if bits >> i & 1)
                if 1 / (1 + np.exp(-z)) >= pii.ADD_AT:
                    want.append((s, k, e))
        got_base, got = pii.all_spans(text, classifier)
        assert got_base == base and got == sorted(base + want), text
        added += len(want)
    assert added > 100


def test_pii_is_linear_on_long_runs():
    for text in ("a" * 300_000, "1" * 300_000, "1." * 150_000, "@" * 300_000, "+1" * 150_000):
        pii.candidates(text)


def test_pii_learns_and_keeps_base_spans(spark):
    texts = [f"call me +1 (555) 010-{1000 + i} or mail u{i}@mail.example.com now" for i in range(40)]
    texts += [f"the card 4539 1488 0343 {6467 + i} was order {1000 + i}" for i in range(40)] + EDGES
    df = docs(spark, texts, extra=True)
    _, classifier = pii.learn(df)
    out = {r["doc_id"]: r for r in pii.find(df, classifier).collect()}
    assert len(out) == len(texts)
    for i, t in enumerate(texts):
        base = [(s["start"], pii.KINDS.index(s["kind"]), s["end"]) for s in out[i]["base"]]
        assert base == _slow_base(t or "")
        assert set(map(tuple, out[i]["base"])) <= set(map(tuple, out[i]["spans"]))
    red = {r["doc_id"]: r for r in pii.redact(df.withColumn("n_chars", F.lit(0).cast("long")), classifier).collect()}
    assert red[0]["text"] == "call me [phone] or mail [email] now" and red[0]["n_chars"] == len(red[0]["text"])
    assert red[80]["text"] is None and red[81]["text"] == "" and red[0]["spans"] == 1
    assert pii.learn(df.limit(0)) is None and pii.find(df.limit(0), None).count() == 0


def test_em_finds_the_reliable_labeler():
    # labeler 0 is always right, labeler 3 guesses; counts of 200 true and 800 false candidates
    kind, votes, n = [], [], []
    for truth, total in ((2, 200), (0, 800)):
        for guess in (0, 2):
            kind.append(0)
            votes.append([truth, truth, 1, guess, 1])
            n.append(total // 2)
    model = pii.estimate(np.array(kind), np.array(votes), np.array(n))
    assert model.prior[0] == pytest.approx(0.2, abs=0.03)
    assert model.says[0, 1, 0, 2] > 0.95 and abs(model.says[0, 1, 3, 2] - 0.5) < 0.1


# --- secrets -------------------------------------------------------------------------


def _slow_secrets(text):
    assign = r"([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
    out = [(m.start(), 0, m.end()) for m in re.finditer(assign, text) if len(m[2]) >= 8]
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text) if len(m[0]) >= 16]
    out += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", text) if len(m[0]) >= 32]
    return sorted(out)


def test_secret_base_equals_the_patterns():
    rnd = random.Random(4)
    pieces = ["password", "PassWd", "token", "api_key", "APIKEY", "ſecret", "secret", "=", ":", " ", '"', "'", "abcd1234", "AKIA", "ABCDEFGH1234", "0123456789abcdef", "é", "\n"]
    for _ in range(4000):
        text = "".join(rnd.choice(pieces) for _ in range(rnd.randint(1, 14)))
        assert secrets.base_spans(text) == _slow_secrets(text), text


def _lines(rnd, n, secret):
    out = []
    for _ in range(n):
        words = ["".join(rnd.choice("aeiounrst") for _ in range(rnd.randint(2, 9))) for _ in range(12)]
        if secret:
            words[rnd.randint(0, 10)] = rnd.choice(["token", "secret"]) + ' = "' + "".join(rnd.choice("0123456789abcdef") for _ in range(40)) + '"'
        out.append(" ".join(words))
    return out


def test_field_finds_held_out_secrets_and_viterbi_is_exact():
    rnd = random.Random(5)
    field = secrets.train(_lines(rnd, 60, True) + _lines(rnd, 200, False))
    decoder = secrets.Decoder(field)
    found = [decoder.spans(t) for t in _lines(rnd, 50, True)]
    assert sum(len(f) == 1 for f in found) >= 48
    assert not any(decoder.spans(t) for t in _lines(rnd, 200, False))
    # against the best of all tag sequences on short texts
    import itertools

    for _ in range(30):
        words = [rnd.choice(["the", "token", "=", "9c8b45435718dcc700c184a7e303cdc6", "x9" * 20, "a"]) for _ in range(5)]
        text = " ".join(words)
        bits = [secrets.BOUNDARY, *(secrets.shape(w) for w in words), secrets.BOUNDARY]
        feats = secrets._unpack(bits, secrets.N_SHAPE)
        near = [0, *(secrets.word_bucket(w) for w in words), 0]
        e = feats[1:-1] @ field.token + feats[:-2] @ field.before + feats[2:] @ field.after + secrets._unpack([secrets.file_bits(text)], secrets.N_FILE)[0] @ field.file
        e = e + field.word_before[near[:-2]] + field.word_after[near[2:]]
        score = lambda tags: sum(e[i, t] + field.moves[(0, *tags)[i], t] for i, t in enumerate(tags))  # noqa: E731, B023
        best = max(itertools.product(range(3), repeat=5), key=score)
        assert decoder.begins(text) == secrets._spans(list(best))
    assert secrets.train(["nothing here"]) is None


def test_field_finds_secrets_that_no_pattern_has():
    rnd = random.Random(6)
    field = secrets.train(_lines(rnd, 80, True) + _lines(rnd, 200, False) + [f"{x} 10.0.{i}.7 +1 (555) 010-{1000 + i} joe.{i}@mail.example.com 4111111111{i + 111111}" for i, x in enumerate(_lines(rnd, 80, False))])
    decoder = secrets.Decoder(field)
    mixed = "ABCDEFGHJKLMNPQRSTUVWXYZabcdefghijkmnopqrstuvwxyz23456789"
    forms = [lambda: "Bearer " + "".join(rnd.choices(mixed, k=36)), lambda: 'pwd = "' + "".join(rnd.choices(mixed, k=20)) + '"', lambda: "auth " + "".join(rnd.choices("0123456789ABCDEF", k=40)), lambda: "key: " + "".join(rnd.choices("0123456789abcdef", k=28))]
    found = total = 0
    for form in forms:
        for line in _lines(rnd, 25, False):
            at, value = line.index(" ", 20) + 1, form()
            text = line[:at] + value + " " + line[at:]
            assert not secrets.base_spans(text)
            total += 1
            found += any(s < at + len(value) and e > at for s, e in decoder.spans(text))
    assert found >= 0.85 * total
    assert sum(bool(decoder.spans(t)) for t in _lines(rnd, 300, False)) == 0
    numbers = [f"{x} 192.168.{i}.4 +1 (555) 010-{2000 + i} ann.{i}@mail.example.com" for i, x in enumerate(_lines(rnd, 100, False))]
    assert sum(bool(decoder.spans(t)) for t in numbers) <= 3


def test_added_spans_stay_apart_from_base_spans():
    rnd = random.Random(7)
    for _ in range(300):
        spans = lambda k: sorted((s, k, s + rnd.randint(1, 9)) for s in rnd.sample(range(60), rnd.randint(0, 6)))  # noqa: E731, B023
        base, cuts = spans(0), sorted(rnd.sample(range(70), 8))
        more = [(s, 3, e) for s, e in zip(cuts[::2], cuts[1::2])]  # as the decoder gives them: apart from one another
        assert secrets.apart(more, base) == [m for m in more if not any(m[0] < b[2] and b[0] < m[2] for b in base)]


def test_secrets_on_edges(spark):
    texts = [*EDGES, *_lines(random.Random(1), 5, True)]
    df = docs(spark, texts, extra=True)
    out = {r["doc_id"]: r for r in secrets.scan(df, secrets.train(secrets.training_lines(df))).collect()}
    for i, t in enumerate(texts):
        assert [(s["start"], secrets.KINDS.index(s["kind"]), s["end"]) for s in out[i]["base"]] == _slow_secrets(t or "")
    assert secrets.scan(df.limit(0), None).count() == 0


# --- BPE -----------------------------------------------------------------------------


def test_bpe_equals_the_library(spark):
    from tokenizers import Tokenizer

    from tierfold import _tokenizer_assets

    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rnd = random.Random(6)
    texts = [*EDGES, "<|endoftext|>", "a<|endoftext|><|endoftext|> b", "we'LL there's  \n\t x", "".join(rnd.choice("etaoinshr") for _ in range(3000))]
    texts += ["".join(rnd.choice("ab'sS \n\tçé1²<|>🙂") for _ in range(rnd.randint(0, 200))) for _ in range(300)]
    out = {r["doc_id"]: r for r in bpe.digests(bpe.encode_documents(docs(spark, texts), "byte_bpe_50k.json")).collect()}
    for i, t in enumerate(texts):
        ids = lib.encode(t or "", add_special_tokens=False).ids
        assert out[i]["n_tokens"] == len(ids)
        assert out[i]["ids_sha256"] == hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest()
        assert out[i]["decoded_sha256"] == hashlib.sha256(lib.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_bpe_short_and_long_words_agree():
    model, rnd = bpe.load("byte_bpe_50k.json"), random.Random(7)
    for _ in range(300):
        word = "".join(rnd.choice("etaoinsh ") for _ in range(rnd.randint(1, 90))).encode()
        assert model.merge_short(word) == model.merge_long(word)


# --- extraction ------------------------------------------------------------------------


def test_extraction_of_a_page():
    page = """<!DOCTYPE html><html><head><title>t</title><style>p{}</style></head><body><header><h1>Site</h1></header>
    <nav><a href=x>Home</a></nav><div class="cookie-notice"><p>We use cookies.</p></div><aside>side</aside>
    <article><header><h2>Title &amp; more</h2></header><p>First  para\n of <b>text</b>.<p>Second <a href="y">link</a> &lt;here&gt;.</p><script>x("</p>")</script>
    <form><p>Subscribe</p></form><div class="ad">Buy now!</div></article><section id="comments"><p>Nice article, I liked it very much indeed.</p></section><footer>(c)</footer><!-- <p>no</p>"""
    assert extract.main_text(page, extract.PRIOR) == "Title & more\n\nFirst para of text.\n\nSecond link <here>."
    assert extract.main_text("", extract.PRIOR) == extract.main_text(None, extract.PRIOR) == ""
    assert extract.main_text("just text", extract.PRIOR) == "just text"


def test_cut_is_minimal():
    import itertools

    rnd = random.Random(8)
    for _ in range(60):
        n = rnd.randint(2, 8)
        blocks = [extract.Block("w " * rnd.randint(1, 40), rnd.randint(0, 2), rnd.random() < 0.2, rnd.choice([0.0, -3.0, -8.0, 2.0]), rnd.randint(0, 20), False, 0, rnd.random() < 0.3) for _ in range(n)]
        lean = extract.capacities(blocks, extract.PRIOR)
        pairs = [(i - 1, i, extract.FOLLOW) for i in range(1, n)]
        last = {}
        for i, b in enumerate(blocks):
            if last.get(b.parent, i) < i - 1:
                pairs.append((last[b.parent], i, extract.SIBLING))
            last[b.parent] = i

        def cost(keep):
            own = sum(max(x, 0) if not k else max(-x, 0) for x, k in zip(lean, keep))
            return own + sum(w for a, b, w in pairs if keep[a] != keep[b])

        best = min(cost(k) for k in itertools.product((False, True), repeat=n))
        assert cost(extract.content_blocks(blocks, extract.PRIOR)) == pytest.approx(best)


def test_extraction_survives_broken_pages(spark):
    pages = [None, "", "<", "<p", "<!--" * 2000, "<div>" * 20_000, "</p>" * 1000, "<a href='" * 1000, "<script>" * 500, "<p>x</p>" * 3000, "&#0;&#xFFFFFFF;&bogus;<p>ok"]
    df = spark.createDataFrame([(i, "u", p) for i, p in enumerate(pages)], "page_id long, url string, html string").withColumn("text", F.lit("clash"))
    out = {r["page_id"]: r["text"] for r in extract.extract(df, extract.learn(df)).collect()}
    assert len(out) == len(pages) and out[0] == out[1] == "" and out[9].count("x") == 3000
    assert extract.extract(df.limit(0), extract.PRIOR).count() == 0


# --- WARC ------------------------------------------------------------------------------


def test_warc_round_trip(spark, tmp_path):
    long = "<p>" + "y" * 200_000
    rows = [(7, "u7", "z" * 200), (3, "u3", "z" * 200), (9, None, "z" * 200), (1, "u", "short"), (2, "u", "short"), (4, "u\r\nX: y", None), (5, "u", ""), (6, "ü", long), (3, "u3", "z" * 200), (None, "n", "z" * 200), (None, "n", "w" * 150)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit("clash")).repartition(3)
    out = [tuple(r) for r in warc.read_archives(warc.write_archives(pages, f"file://{tmp_path}/w")).collect()]
    assert len(out) == len(rows)
    by = {(r[0], r[1], r[3], r[4]) for r in out}
    assert {(3, 200, "response", None), (7, 200, "revisit", 3), (9, 200, "revisit", 3), (None, 200, "revisit", 3), (1, 5, "response", None), (2, 5, "response", None), (4, 0, "response", None), (5, 0, "response", None), (6, len(long), "response", None), (None, 150, "response", None)} == by
    assert all(r[2] == hashlib.sha256((next(h for p, _, h in rows if p == r[0] and len(h or "") == r[1]) or "").encode()).hexdigest() for r in out)
    assert warc.read_archives(warc.write_archives(pages.limit(0), f"file://{tmp_path}/e")).count() == 0


def test_warc_reader_refuses_damage():
    good = warc.record_bytes(1, "u", b"payload", hashlib.sha256(b"payload").hexdigest(), None, 7)
    assert list(warc.read_archive(io.BytesIO(good * 3)))[2][0] == 1
    wrong = warc.record_bytes(1, "u", b"payload", hashlib.sha256(b"other").hexdigest(), None, 7)
    for bad in (wrong, good[:-4], b"not gzip", good + b"tail"):
        with pytest.raises(warc.DamagedArchive):
            list(warc.read_archive(io.BytesIO(bad)))
    import zlib

    def member(text):
        squeeze = zlib.compressobj(6, zlib.DEFLATED, 31)
        return squeeze.compress(text) + squeeze.flush()

    for text in (b"HTTP/1.1\r\n\r\n", b"WARC/1.1\r\nWARC-Type: response\r\n\r\nx\r\n\r\n", b"x" * 3_000_000, zlib.decompress(good, 31) + b"y", zlib.decompress(good, 31)[:-6]):
        with pytest.raises(warc.DamagedArchive):
            list(warc.read_archive(io.BytesIO(member(text))))


def test_warc_reader_holds_no_whole_record():
    import tracemalloc

    payload = b"z" * 60_000_000
    archive = warc.record_bytes(1, "u", payload, hashlib.sha256(payload).hexdigest(), None, len(payload))
    archive += b"".join(warc.record_bytes(i, "u", b"page %d" % i, hashlib.sha256(b"page %d" % i).hexdigest(), None, 6 + (i > 9)) for i in range(2, 90))
    tracemalloc.start()
    out = list(warc.read_archive(io.BytesIO(archive)))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert [r[0] for r in out] == list(range(1, 90)) and out[0][1] == len(payload) and peak < 8_000_000
    for step in (1, 7):
        warc.STEP, before = step, warc.STEP
        try:
            assert [r[0] for r in warc.read_archive(io.BytesIO(archive[-3000:][archive[-3000:].index(b"\x1f\x8b\x08") :]))][-1] == 89
        finally:
            warc.STEP = before


# --- decontamination ---------------------------------------------------------------------


def _items(rnd, n):
    vocabulary = ["".join(rnd.choice("abcdefgh") for _ in range(rnd.randint(2, 4))) for _ in range(400)]
    sentence = lambda k: " ".join(rnd.choice(vocabulary) for _ in range(k)).capitalize() + "."
    return vocabulary, [(i, sentence(rnd.randint(8, 20)) + " " + sentence(rnd.randint(5, 12))) for i in range(n)]


def test_decontamination_against_brute_force(spark):
    rnd = random.Random(9)
    vocabulary, items = _items(rnd, 40)
    filler = lambda k: " ".join(rnd.choice(vocabulary) for _ in range(k))
    texts = [filler(300) for _ in range(40)]
    texts += [filler(rnd.randint(0, 400)) + " " + items[i][1].upper().replace(" ", "### ") + " " + filler(rnd.randint(0, 400)) for i in range(40)]
    texts += [filler(150) + " " + items[i][1].split(".")[0] for i in range(5)] + EDGES
    found = {(r["doc_id"], r["item_id"]) for r in decontam.contaminated(docs(spark, texts, extra=True), spark.createDataFrame([*items, (99, None), (98, "")], "item_id long, text string")).collect()}
    slow = set()
    for d, t in enumerate(texts):
        have = decontam.grams(decontam.words(t))
        for i, item in items:
            q, a = (decontam.grams(p) for p in decontam.question_answer(item))
            if decontam.words(t) and len(q & have) / len(q) >= decontam.OVERLAP and len(a & have) / len(a) >= decontam.OVERLAP:
                slow.add((d, i))
    assert found == slow and len(found) >= 40
    kept = decontam.drop_contaminated(docs(spark, texts, extra=True), spark.createDataFrame(items, "item_id long, text string"))
    assert {r["doc_id"] for r in kept.collect()} == set(range(len(texts))) - {d for d, _ in found}
    assert decontam.contaminated(docs(spark, texts), spark.createDataFrame([], "item_id long, text string")).count() == 0


def test_block_bounds_lose_nothing():
    rnd = random.Random(10)
    vocabulary, items = _items(rnd, 60)
    index = decontam.ItemIndex(items)
    dense = np.zeros((len(index.ids), len(index.term)))
    for t in range(len(index.term)):
        at = slice(index.post_at[t], index.post_at[t + 1])
        dense[index.post_item[at], t] = index.post_impact[at]
    for _ in range(200):
        terms = np.unique([index.term[w] for w in rnd.choices(vocabulary, k=60) if w in index.term])
        rare = terms[terms < index.n_rare]
        live = index.live_blocks(np.zeros(len(rare), dtype=np.int64), rare, 1, least=0.3)[0]
        want = dense[:, terms].sum(axis=1)
        for some in (live, np.ones_like(live)):
            got = dict(index.retrieve(terms, some, least=0.3))
            assert set(got) == set(np.flatnonzero(want >= 0.3)) and all(abs(got[i] - want[i]) < 1e-9 for i in got)


def test_bounds_are_summed_in_slices(monkeypatch):
    rnd = random.Random(11)
    vocabulary, items = _items(rnd, 80)
    text = " ".join(" ".join(rnd.choices(vocabulary, k=90)) + " " + items[i][1] for i in range(0, 80, 7))
    index = decontam.ItemIndex(items)
    whole = index.leaks(text)
    assert sorted(h[0] for h in whole) == [i for i, _ in items[::7]]
    monkeypatch.setattr(decontam, "SLICE_CELLS", 1)
    assert index.leaks(text) == whole


def test_cursors_skip_what_cannot_reach_the_threshold():
    rnd = random.Random(12)
    vocabulary, items = _items(rnd, 400)
    index, scored = decontam.ItemIndex(items), []
    terms = np.unique([index.term[w] for w in decontam.words(items[123][1])])
    bounds = decontam.ItemIndex._block_bound
    decontam.ItemIndex._block_bound = lambda self, t, b: scored.append(b) or bounds(self, t, b)
    try:
        found = index.retrieve(terms, np.ones(index.n_blocks, dtype=bool))
    finally:
        decontam.ItemIndex._block_bound = bounds
    assert [int(index.ids[i]) for i, _ in found] == [123] and len(set(scored)) < index.n_blocks
