"""The training-data operators against brute force, libraries and round trips."""

from __future__ import annotations

import hashlib
import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
from provgraph import _tokenizer_assets as P
import pytest
from pyspark.sql import functions as F

from provgraph.llm import fingerprints, html, jaccard, packing, pieces, pii, ppm, quality, token_files, urls
from provgraph.llm.components import components
from provgraph.llm.encoding import TextEncoder

ODD = ["", "a", " a", "a  b", "tab\tx", "it's I'LL don't", "ÀÉÎ ßtraße İstanbul ΣΑΣ", "日本 語", "x́ é", " nbsp  x", "½ ² 3⁴", "a\x1cb", "<|endoftext|> hi", "x" * 300 + " " + "é" * 120, "12 345,67% #@!\n\n  new"]
DOCS = [(1, "one two three four five six seven eight nine ten"), (2, None), (3, ""), (4, "  \n\t "), (5, "one two three four five six seven eight nine ten"), (6, "Mail me: jo.doe@mail7.example.com or +1 (269) 555-3296."), (7, "ünïcode ☃ " * 50), (8, "x " * 6000)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, i) for i, t in DOCS], "doc_id long, text string, sequence_id long")


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], "doc_id long, text string")


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_texts_encode_as_the_library(name):
    enc = TextEncoder(P.path(name))
    assert enc.merges is not None
    for text in [*ODD, *(t or "" for _, t in DOCS)]:
        assert enc.encode(text).tolist() == enc.library.encode(text, add_special_tokens=False).ids


def _covers(rows, counts, capacity):
    bins = defaultdict(list)
    for n, low, high, base, each, offset in rows.tolist():
        for r in range(low, high):
            bins[base + (r - low) // each].append((offset + (r - low) % each * n, n))
    assert sum(map(len, bins.values())) == sum(counts.values())
    for held in bins.values():
        at = 0
        for offset, n in sorted(held):
            assert offset == at
            at += n
        assert at <= capacity
    return len(bins)


@pytest.mark.parametrize("part", [2, 3, 8])
def test_plans_hold_every_piece_once(part):
    r = random.Random(part)
    counts = Counter(min(256, int(r.lognormvariate(4, 1)) + 1) for _ in range(3000))
    rows, made = packing.plan(counts, 256, part, 16)
    assert _covers(rows, counts, 256) == made
    assert made <= 1.05 * sum(n * c for n, c in counts.items()) / 256 + 2


def test_best_plan_reaches_the_bound_where_it_can():
    counts = {1500: 10, 548: 10, 2048: 3, 4: 2}
    rows, made = packing.best_plan(counts)
    assert made == 14 and _covers(rows, counts, 2048) == 14
    assert packing.best_plan({})[1] == 0


def test_packing(docs, nothing):
    rows = packing.best_fit_packing(docs, P.path("word_bpe_49k.json"), 64).collect()
    lib = TextEncoder(P.path("word_bpe_49k.json")).library
    got = {(r.doc_id, r.piece): r for r in rows}
    for i, t in DOCS:
        ids = np.array(lib.encode(t or "", add_special_tokens=False).ids + [0], "<u4")
        for k in range(0, len(ids), 64):
            r = got.pop((i, k // 64))
            assert (r.start, r.length, r.ids_crc32) == (k, len(ids[k : k + 64]), zlib.crc32(ids[k : k + 64].tobytes()))
    assert not got
    by = defaultdict(list)
    for r in rows:
        by[r.sequence_id].append((r.offset, r.length))
    for held in by.values():  # gapless from 0
        assert [o for o, _ in sorted(held)] == [sum(n for _, n in sorted(held)[:k]) for k in range(len(held))] and sum(n for _, n in held) <= 64
    assert packing.best_fit_packing(nothing, P.path("word_bpe_49k.json")).count() == 0


def test_components_do_not_end_half_way(spark):
    with pytest.raises(ValueError):
        components(spark.createDataFrame([(k, k + 1) for k in range(9)], "u long, v long"), most_rounds=1)


def test_pieces_of_one_length_fill_many_buckets(spark):
    rows = [(k % 50 if k % 7 else None, 0, 100 if k % 3 else 30 + k % 5) for k in range(600)]
    pieces = spark.createDataFrame(rows, "doc_id long, piece int, length long")
    out = packing.pack(pieces, 256, bucket_rows=16).collect()
    assert Counter((x.doc_id, x.length) for x in out) == Counter((i, n) for i, _, n in rows)
    by = defaultdict(list)
    for x in out:
        by[x.sequence_id].append((x.offset, x.length))
    for held in by.values():
        assert [o for o, _ in sorted(held)] == [sum(n for _, n in sorted(held)[:k]) for k in range(len(held))] and sum(n for _, n in held) <= 256


def test_repeat_words_against_brute_force():
    r = random.Random(1)
    for _ in range(60):
        words = [r.choice("abc") for _ in range(r.randint(0, 60))]
        seen, marked = Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7)), set()
        for i in range(len(words) - 7):
            if seen[tuple(words[i : i + 8])] > 1:
                marked |= set(range(i, i + 8))
        assert quality.Text(" ".join(words)).n_repeat_words == len(marked)


def test_quality(docs, nothing):
    rows = {r.doc_id: r for r in quality.measure(docs).collect()}
    assert rows[2].n_words == rows[3].n_words == rows[4].n_words == 0 and rows[2].base_failed and not rows[2].kept
    assert rows[8].n_words == 6000 and rows[8].n_repeat_words == 6000 and not rows[8].kept
    text = "alpha beta gamma delta epsilon zeta eta theta iota kappa lamda mu nu xi omicron pi rho sigma tau upsilon phi"
    assert quality.first_rejection(quality.Text(text), quality.RULES) is None
    assert quality.first_rejection(quality.Text(text + " ###"), quality.RULES) == "symbols"
    assert quality.measure(nothing).count() == 0
    order = quality.ordered([t for _, t in DOCS] * 20)
    assert {r.name for r in order} == {r.name for r in quality.RULES}
    for _, t in DOCS:  # the order never changes a verdict
        assert (quality.first_rejection(quality.Text(t), order) is None) == (quality.first_rejection(quality.Text(t), quality.RULES) is None)


def _ppm_brute(train, text, order):
    counts = defaultdict(Counter)
    for t in train:
        h = [0] * order
        for s in [b + 1 for b in t.encode()] + [0]:
            for k in range(order + 1):
                counts[tuple(h[order - k :])][s] += 1
            h = (h + [s])[1:]
    h, out = [0] * order, 0.0
    for s in [b + 1 for b in text.encode()] + [0]:
        gone = set()
        for k in range(order, -1, -1):
            met = counts.get(tuple(h[order - k :]))
            if not met:
                continue
            left = {x: c for x, c in met.items() if x not in gone}
            whole = sum(left.values()) + len(left)
            if s in left:
                out += math.log10(left[s] / whole)
                break
            if left:
                out += math.log10(len(left) / whole)
            gone |= met.keys()
        else:
            out -= math.log10(257 - len(gone))
        h = (h + [s])[1:]
    return out


def test_trie_scores_against_brute_force():
    train, asked = ["abracadabra", "", "the cat the mat", "ünï"], ["abra", "the hat", "", "zz€", "cat"]
    keys, n = np.unique(ppm.grams(train), return_counts=True)
    model = ppm.Model.of(keys, n)
    for t, v in zip(asked, model.scores(asked), strict=True):
        assert v == pytest.approx(_ppm_brute(train, t, 4), abs=1e-9)
    empty = ppm.Model.of(np.zeros(0, np.uint64), np.zeros(0, np.int64))
    assert empty.scores(["ab"])[0] == pytest.approx(-3 * math.log10(257))
    r = random.Random(2)
    assert ppm.adaptive_bits("ab" * 30) < 120 < ppm.adaptive_bits("".join(r.choice("abcdefghijklmnop") for _ in range(60)))


@pytest.mark.parametrize("frequent", [2, 1000])
def test_scores(docs, nothing, frequent):
    rows = {r.doc_id: r for r in ppm.score(docs, frequent=frequent).collect()}
    train = [(i, t) for i, t in DOCS if not ppm.held_out(i)]
    counts = Counter(w for _, t in train for w in ppm.words(t))
    total, kinds = sum(counts.values()) + len(train), len(counts) + 1
    for i, t in DOCS:
        tokens = [counts[w] for w in ppm.words(t)] + [len(train)]
        r = rows[i]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (ppm.held_out(i), len(tokens), sum(c > 0 for c in tokens), total)
        assert r.base_score == pytest.approx(sum(math.log10((c + 0.1) / (total + 0.1 * (kinds + 1))) for c in tokens))
        assert r.score == pytest.approx(_ppm_brute([t or "" for _, t in train], t or "", 4))
    assert ppm.score(nothing).count() == 0


def test_windows_have_every_gram_once():
    r = random.Random(1)
    for n in (0, 1, 5, 63, 64, 65, 128, 300):
        text = "".join(r.choice("abé") for _ in range(n))
        for size in (7, 64):
            assert np.concatenate(list(ppm.windows(text, 4, size))).tolist() == ppm.grams([text], 4).tolist()


def test_long_texts_are_scored_in_windows(spark, monkeypatch):
    texts = [(1, "the cat sat " * 40), (2, "on the mat " * 90), (3, None), (None, "x" * 700), (11, "the mat " * 70)]
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    train = [t or "" for i, t in texts if not ppm.held_out(i)]
    model = ppm.train(docs)
    whole = model.scores([t for _, t in texts])
    monkeypatch.setattr(ppm, "LONG", 100)
    assert model.scores([t for _, t in texts]) == pytest.approx(whole)
    assert whole[0] == pytest.approx(_ppm_brute(train, texts[0][1], 4))
    ready = ppm.Ready(np.zeros(0, np.uint64), np.zeros(0), 4)
    assert ppm.whole_scores(ready, [texts[1][1]])[2] == [np.unique(ppm.grams([texts[1][1]]), return_counts=True)[1].tolist()]
    with pytest.raises(ValueError):
        ppm.train(docs, max_grams=10)


@pytest.mark.parametrize("sent", [0, 1, 40])
def test_scores_do_not_depend_on_what_is_sent_out(docs, sent):
    train = [t or "" for i, t in DOCS if not ppm.held_out(i)]
    for r in ppm.score(docs, max_grams=sent).collect():
        assert r.score == pytest.approx(_ppm_brute(train, dict(DOCS)[r.doc_id] or "", 4), abs=1e-9)


def test_fingerprints(docs, nothing):
    rows = {r.doc_id: r for r in fingerprints.compare_with_next(docs, 3).collect()}
    for k, (i, t) in enumerate(DOCS):
        t, nxt = t or "", DOCS[(k + 1) % len(DOCS)][1] or ""
        edited = t[: len(t) - len(t) // 2] + nxt[: len(t) // 2]
        r = rows[i]
        assert (r.n_chars, r.edited_sha256, r.fingerprint) == (len(t), hashlib.sha256(edited.encode()).hexdigest(), fingerprints.digest(t))
        assert r.near_next == float(fingerprints.fold(t) == fingerprints.fold(nxt)) and r.near_edited == float(fingerprints.fold(t) == fingerprints.fold(edited))
    assert fingerprints.compare_with_next(nothing).count() == 0
    classes = {r.doc_id: (r.class_id, r.copies) for r in fingerprints.duplicate_classes(docs).collect()}
    assert classes[5] == (1, 2) and classes[4] == (2, 3)
    assert fingerprints.digest("ＡＢＣ  Straße") == fingerprints.digest("abc strasse")


def test_fingerprints_of_null_and_repeated_ids_in_many_blocks(spark):
    r = random.Random(4)
    rows = [(r.choice([None, None, 7, *range(40)]), r.choice([None, "", "a b", "Lang " * 3000, f"text {k} " * (k % 9), "x" * (k % 50)]), "kept out") for k in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, block string").repartition(5)
    got = fingerprints.compare_with_next(docs, 10).collect()
    assert sorted((x.doc_id is not None, x.doc_id or 0, x.n_chars, x.fingerprint) for x in got) == sorted((i is not None, i or 0, len(t or ""), fingerprints.digest(t)) for i, t, _ in rows)
    tie = {(x.doc_id, x.text): x.tie for x in docs.selectExpr("doc_id", "text", "xxhash64(text) as tie").collect()}
    ordered = sorted(rows, key=lambda x: (-(1 << 63) if x[0] is None else x[0], tie[x[0], x[1]], x[1] or ""))
    want = Counter()
    for (i, t, _), (_, after, _) in zip(ordered, ordered[1:] + ordered[:1]):
        t, after = t or "", after or ""
        want[i, hashlib.sha256((t[: len(t) - len(t) // 2] + after[: len(t) // 2]).encode()).hexdigest(), float(fingerprints.fold(t) == fingerprints.fold(after))] += 1
    assert Counter((x.doc_id, x.edited_sha256, x.near_next) for x in got) == want
    cuts = fingerprints.Cuts([5, 5, 5, 5, 9])
    assert sorted(set(cuts.of(np.full(1000, 5), np.random.default_rng(0).integers(-(1 << 63), (1 << 63) - 1, 1000)).tolist())) == [1, 2, 3, 4]
    assert cuts.of(np.array([4, 9, 10]), np.zeros(3, np.int64)).tolist() == [0, 5, 5]


def test_buckets_are_compared_whoever_their_members_are(spark):
    docs = spark.createDataFrame([(None, "a"), (None, "b"), (3, "c")], "doc_id long, text string")
    prints = docs.selectExpr("doc_id", "case when doc_id is null then 'same' else 'other' end as fingerprint")
    real = fingerprints.xxhash.xxh3_128_hexdigest
    assert fingerprints.collisions(docs, prints).count() == 0 and real(b"a") != real(b"b")


def test_differing_bytes_in_a_bucket_are_told_apart(spark):
    base = spark.createDataFrame([(1, "h", "x"), (2, "h", "y"), (3, "k", "z")], "doc_id long, fingerprint string, exact string")
    clash = spark.createDataFrame([("h",)], "fingerprint string")
    assert {r.fingerprint for r in fingerprints.told_apart(base, clash, ["fingerprint"]).collect()} == {"h-x", "h-y", "k"}


PAGE = """<html><head><title>T</title><style>p{}</style></head><body><nav><ul><li><a href="/a">Menu</a></li></ul></nav><div class="ad">Buy</div>
<article><header><h1>Head &amp;amp; line</h1></header><p><b>One<br><p>Two &lt;x&gt;
 three</p><!-- no --><div class="comments">Nice!</div><form>q</form></article><aside>side</aside><footer>&copy; me"""


def test_main_text(spark):
    assert html.main_text(PAGE) == "Head &amp; line\nOne\nTwo <x> three"
    assert html.main_text(None) == html.main_text("") == ""
    assert html.main_text("<p>a<p>b<div>c") == "a\nb\nc"


def test_classes_do_not_name_the_article(spark):
    article = "<article><div class='article-header'><h1>Head {0}</h1></div><section id='search'><p>Found {0}</p></section><div class='notice'>Same notice</div><div class='ad'>Buy {0}</div></article>"
    for before, after in (("<body class='has-sidebar'>", ""), ("<div class='content with-sidebar'>", "<div class='sidebar'>x</div></div>"), ("<main class='no-header'>", "</main><footer>f</footer>"), ("<form>", "</form>")):
        assert html.main_text(before + article.format(1) + after) == "Head 1\nFound 1\nSame notice"
    assert html.main_text("<div class='content with-sidebar'><p>A long text</p><div class='sidebar'>x</div></div>") == "A long text"
    pages = spark.createDataFrame([(i, f"http://h.example/{i}", "<nav>n</nav>" + article.format(i)) for i in range(40)], "page_id long, url string, html string")
    assert {r.page_id: r.text for r in html.extract(pages).collect()} == {i: f"Head {i}\nFound {i}" for i in range(40)}


def test_importance_is_that_of_the_counted_entropies(spark):
    r = random.Random(6)
    rows = [(h, 7, 0, r.choice("aabc"), r.choice("xy")) for h in ("u", "v") for _ in range(40)]
    seen = spark.createDataFrame(rows, "host string, branch long, prior int, content string, style string")
    for row in html.importance(seen, "host", "branch").collect():
        want = 0.0
        for at, weight in ((3, 0.9), (4, 0.1)):
            counts = Counter(x[at] for x in rows if x[0] == row.host).values()
            want += weight * math.exp(-sum(c / 40 * math.log(c / 40) for c in counts)) / 40
        assert row.importance == pytest.approx(want) and row.pages == 40


def test_tree_decides_and_names_are_a_prior(spark):
    ads, r = [f"offer number {k} of ours" for k in range(4)], random.Random(2)
    page = lambda h, i: f"<div class='zone'>{r.choice(ads)}</div><div class='search'>Found {i} things of {h}</div><div class='promo'>{r.choice(ads)} at {h}</div><p>Story {i} on its own</p>"
    rows = [(k, f"http://{h}/{k}", page(h, k)) for k, h in enumerate(["big.example"] * 60 + [f"small{k}.example" for k in range(30)])]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    out = {x.page_id: x.text for x in html.extract(pages.withColumn("tree", F.lit(1))).collect()}
    assert all(out[k] == f"Found {k} things of {rows[k][1].split('/')[2]}\nStory {k} on its own" for k in out)
    assert html.removed_branches(pages).count() == 31
    assert html.main_text(rows[0][2]).startswith("offer")  # without a tree names alone decide


def test_odd_markup():
    assert html.main_text('<article><p>one <span class="advert">Buy <span>x</span></span>two<p title="5" 6">three<p title=\'a">four</article>') == "one two\nthree\nfour"
    assert html.main_text("<p " + "a" * 50_000 + ">x" + "<" * 1000) == "x" + "<" * 1000
    assert len(html.main_text("<div>" * 3000 + "deep" + "<p>word</p>" * 20_000)) == 4 + 5 * 20_000


def test_style_tree_removes_what_a_site_repeats(spark):
    rows = [(i, f"http://h.example/{i}", f"<body><div class='x1'>Always the same line</div><div class='x2'>Story {i} of its own</div></body>") for i in range(60)]
    rows += [(100, None, None), (101, "no scheme", "<div class='x1'>Always the same line</div>"), (1, "http://h.example/1", rows[1][2])]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    out = {r.page_id: r.text for r in html.extract(pages).collect()}
    assert out[5] == "Story 5 of its own" and out[100] == "" and out[101] == ""
    assert html.extract(pages.limit(0)).count() == 0


def test_pieces_are_the_library_s(docs, nothing):
    from sentencepiece import SentencePieceProcessor

    path = P.path("piece_bpe_32k.model")
    lib, own = SentencePieceProcessor(model_file=path), pieces.model(path)
    texts = [*ODD, *(t or "" for _, t in DOCS), "ab" * 400, "é" * 200 + "日本" * 60]
    for t, ids in zip(texts, own.encode(texts), strict=True):
        assert np.frombuffer(ids, "<u4").tolist() == lib.encode(t)
        assert own.decode(ids) == t
    assert all(r.same for r in pieces.encoded_and_decoded(docs, path).collect())
    assert {r.doc_id: r.text for r in pieces.decode(pieces.encode(docs, path), path).collect()} == {i: t or "" for i, t in DOCS}
    assert pieces.encode(nothing, path).count() == 0


def test_viterbi_finds_the_best_cut():
    own = pieces.model(P.path("piece_bpe_32k.model"))
    score = {own.names[i]: s for i, s in zip(own.ids, own.scores, strict=True)}
    for word in ("▁the", "▁unbelievable", "▁x日y", "▁" * 5 + "q", "▁internationalization", "▁" + "abcé日" * 30):
        best = [0.0] + [-math.inf] * len(word)
        for j in range(1, len(word) + 1):
            for i in range(max(0, j - own.longest), j):
                s = score.get(word[i:j], own.uncovered if i == j - 1 else None)
                if s is not None:
                    best[j] = max(best[j], best[i] + s)
        (_, ids, total) = own.search([word])[word]
        assert total == pytest.approx(best[-1])
        names, got, k = [int(i) for i in np.frombuffer(ids, "<u4")], 0.0, 0
        while k < len(names):  # a run of bytes stands for one character that no piece covers
            if names[k] in own.bytes_of:
                lead = own.bytes_of[names[k]]
                k, got = k + (1 if lead < 0x80 else 2 if lead < 0xE0 else 3), got + own.uncovered
            else:
                k, got = k + 1, got + score[own.names[names[k]]]
        assert got == pytest.approx(best[-1]) and own.decode(ids) == word.replace("▁", " ")[1:]


def test_pieces_of_very_long_and_odd_rows(spark):
    path = P.path("piece_bpe_32k.model")
    long = "word " * 40_000 + "x" * 3000
    docs = spark.createDataFrame([(None, long, 1), (None, None, 2), (3, "日" * 500, 3), (3, "日" * 500, 3)], "doc_id long, text string, ids int")
    rows = pieces.encoded_and_decoded(docs, path).collect()
    assert len(rows) == 4 and all(r.same for r in rows)
    assert sorted((r.n_pieces, r.viterbi_pieces) for r in rows)[0] == (0, 0)


def _links(texts, n, percent):
    sets = {}
    for i, t in texts:
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} or ({tuple(w)} if w else set())
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in sets:
            both = len(sets[a] & sets[b])
            if a < b and both and 100 * both >= percent * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), root(i)) for i in sets}


@pytest.mark.parametrize(("n", "percent"), [(3, 90), (5, 80)])
def test_join_against_brute_force(spark, n, percent):
    r = random.Random(n)
    base = [" ".join(r.choice("abcdefgh") + str(r.randint(0, 9)) for _ in range(k)) for k in (2, 8, 25, 60, 150)]
    texts = [(900, None), (901, ""), (902, " \n")]
    for i in range(160):
        words = r.choice(base).split()
        for _ in range(r.choice([0, 0, 1, 1, 2, 4])):
            words[r.randrange(len(words))] = "z" + str(r.randint(0, 99))
        texts.append((i, " ".join(words)))
    docs = spark.createDataFrame([(i, t, 1) for i, t in texts], "doc_id long, text string, component int")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.link_components(docs, n, percent).collect()}
    want = _links(texts, n, percent)
    assert got == want
    kept = {r.doc_id for r in jaccard.representatives(docs, n, percent).collect()}
    assert kept == {i for i, (_, c) in want.items() if c == i}


def test_signatures_lose_no_pair():
    r = random.Random(4)
    for percent in (80, 90):
        bands = jaccard.Bands(percent)
        for _ in range(300):
            size = r.randint(1, 200)
            a = np.unique(np.array([r.getrandbits(64) for _ in range(size)], np.uint64))
            keep = max(1, int(size * (1 - r.random() * 0.25)))
            b = np.unique(np.concatenate([a[:keep], np.array([r.getrandbits(64) for _ in range(r.randint(0, size // 8))], np.uint64)]))
            if jaccard.similar(a, b, percent) and not np.array_equal(a, b):  # equal sets are linked without signatures
                (sa, la), (sb, lb) = bands.signatures(a), bands.signatures(b)
                common = set(sa.tolist()) & set(sb.tolist())
                assert any(x is not None and y is not None and sum(s & 1 == k for s in common) >= max(x, y, 1) for k, (x, y) in enumerate(zip(la, lb, strict=True)))


def test_subsets_that_two_sets_agree_on_are_counted():
    r = random.Random(9)
    for parts, second in ((1, 3), (2, 3), (5, 3), (1, 2), (4, 2)):
        for apart in range(2 * parts):
            worst = 99
            for _ in range(400):  # differences fall into any second-level parts
                spoilt = [set() for _ in range(parts)]
                for _ in range(apart):
                    spoilt[r.randrange(parts)].add(r.randrange(second))
                worst = min(worst, sum({0: second, 1: 1}.get(len(s), 0) for s in spoilt))
            assert 1 <= jaccard.Bands.shared(parts, apart, second) <= worst


def test_rows_of_a_slice_meet_within_it():
    rows = jaccard._dealt(np.array([5, 5, 5, 8], np.int64), np.array([3, 1, 2, 3], np.int64)).to_pylist()
    assert sorted((x["sign"], x["doc"]) for x in rows if x["pivot"] is None) == [(5, 1), (8, 3)]
    assert sorted((x["sign"], x["doc"], x["pivot"]) for x in rows if x["pivot"] is not None) == [(5, 1, 1), (5, 2, 1), (5, 3, 1)]


def test_join_of_long_null_and_repeated_rows(spark):
    long = " ".join(f"w{k % 977}x{k % 31}" for k in range(60_000))
    rows = [(1, long), (2, long + " end"), (3, None), (None, long), (None, "a b c"), (4, "A  b c"), (4, "a b c"), (5, "a b"), (6, "a b")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(6)
    got = Counter((x.doc_id, x.n_shingles > 0, x.component_id) for x in jaccard.link_components(docs, 3, 90).collect())
    assert got == Counter([(1, True, 1), (2, True, 1), (3, False, 3), (None, True, None), (None, True, None), (4, True, 4), (4, True, 4), (5, True, 5), (6, True, 5)])
    kept = Counter(x.doc_id for x in jaccard.representatives(docs, 3, 90).collect())
    assert kept == Counter([1, 3, None, None, 4, 4, 5])


def test_join_of_nothing(nothing):
    assert jaccard.link_components(nothing).count() == 0


def test_urls(spark):
    given = ["http://a.example.net/en/x?q", "http://A.Example.NET/de", "https://x.example.com/de/1#f", "https://x.example.com/dex", "http://w.org/fr/", "http://net/", "http://notnet/", "nothing", None, "http://h.net", "http://h.net?x/en/"]
    pages = spark.createDataFrame(list(enumerate(given)), "page_id long, url string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urls.judge(pages.unionByName(pages)).collect()}
    assert got[0] == ("a.example.net", "/en/x", "example.net/en/", "allow")
    assert got[1] == ("a.example.net", "/de", "net/", "block")
    assert got[2] == ("x.example.com", "/de/1", "example.com/de/", "block") and got[3][2:] == (None, "allow")
    assert got[4][2:] == ("org/fr/", "allow") and got[5][2:] == ("net/", "block") and got[6][2:] == (None, "allow")
    assert got[7] == got[8] == ("", "", None, "allow") and got[9] == ("h.net", "", None, "allow") and got[10] == ("h.net", "", None, "allow")
    assert urls.judge(pages.limit(0)).count() == 0


def test_base_spans():
    text = "x.y@z-1.co.uk, 300.1.1.1; 10.0.0.255, 4111 1111 1111 1111, +1 (269) 555-3296 +12"
    assert [(text[a:b], k) for a, b, k in pii.base_spans(text)] == [("x.y@z-1.co.uk", "email"), ("10.0.0.255", "ip"), ("4111 1111 1111 1111", "card"), ("+1 (269) 555-3296", "phone")]
    assert pii.base_spans("7 4111 1111 1111 1111") == []  # the longer run fails its checksum and is not tried again
    assert pii.masked("a b@c.de z", pii.base_spans("a b@c.de z")) == "a <email> z"


def test_model_on_held_out_lines():
    model = pii.train()
    lines = pii.made_lines(300, 99)
    right = sum([s for a, b in pii.regions(t) for s in model.decode(t, a, b)] == spans for t, spans in lines)
    assert right >= 0.95 * len(lines)


def test_keys_of_any_length():
    model, r = pii.train(), random.Random(8)
    hexa = lambda k: "".join(r.choice("0123456789abcdef") for _ in range(k))
    for key in [*(hexa(n) for n in (40, 64, 128) for _ in range(100)), "0a" * 20, "0a" * 64, "abcdef" * 10 + "0123", "0123" + "abcdef" * 10]:
        for lead, tail in (('token = "', '"'), ("api_key=", "")):
            text = f"vero lam {lead}{key}{tail} non"
            spans = pii.find_spans(text, model)[1]
            assert (9 + len(lead), 9 + len(lead) + len(key), "secret") in spans
            assert pii.masked(text, spans) in (text.replace(key, "<secret>"), text.replace(key, "<card>"))


def test_decoding_is_the_best_of_all_segmentations():
    model, r = pii.train(), random.Random(3)
    for text, _ in pii.made_lines(120, 41):
        for start, stop in pii.regions(text):
            lattice = pii.Lattice(text, start, stop)
            if not 0 < len(lattice.segments) <= 14:
                continue
            scores = model._scores([model._ids(f) for f in lattice.features])
            ways = [()]
            for k, (i, j) in enumerate(lattice.segments):
                ways += [(*way, k) for way in ways if all(lattice.segments[m][1] <= i or lattice.segments[m][0] >= j for m in way)]
            got = model.decode(text, start, stop)
            places = {(lattice.bounds[i], lattice.bounds[j]): k for k, (i, j) in enumerate(lattice.segments)}
            value = sum(scores[places[a, b], pii.KINDS.index(kind)] for a, b, kind in got)
            assert value == pytest.approx(max(sum(scores[k].max() for k in way) for way in ways))
            # the likelihood of every segment and kind, by summing over all segmentations and kinds
            weight = {way: math.prod(np.exp(scores[k]).sum() for k in way) for way in ways}
            likely = model.expected(lattice, scores, model._ending(lattice))
            k, kind = r.randrange(len(lattice.segments)), r.randrange(len(pii.KINDS))
            want = sum(w for way, w in weight.items() if k in way) / sum(weight.values()) * np.exp(scores[k, kind]) / np.exp(scores[k]).sum()
            assert likely[k, kind] == pytest.approx(want)


def test_base_spans_are_those_of_the_patterns():
    r = random.Random(12)
    for _ in range(4000):
        text = "".join(r.choices(["a", "B", "7", "12", "300", ".", ".", "@", "@", "-", "_", "+", " ", "(", "é", "1.2.3.4", "x@y.z"], k=r.randint(1, 25)))
        want = [(*m.span(), "email") for m in pii.EMAIL.finditer(text)] + [(*m.span(), "ip") for m in pii.IP.finditer(text) if all(int(p) <= 255 for p in m[0].split("."))]
        assert [s for s in pii.base_spans(text) if s[2] in ("email", "ip")] == sorted(want, key=pii._order), text


def test_join_holds_no_large_broadcast(spark, monkeypatch):
    """Above the bounds tables are joined by shuffling, with pivots of several parts and several blocks, and workers
    need no pandas; components stay those of brute force."""
    r = random.Random(5)
    base = [" ".join(r.choice("abcdefgh") + str(r.randint(0, 9)) for _ in range(k)) for k in (25, 60, 150)]
    texts = [(900, None), (901, "")]
    for i in range(100):
        words = r.choice(base).split()
        for _ in range(r.choice([0, 1, 2, 4])):
            words[r.randrange(len(words))] = "z" + str(r.randint(0, 99))
        texts.append((i, " ".join(words)))
    for name, most in (("BROADCAST_IDS", 3), ("BROADCAST_ROWS", 3), ("PER_PIVOT", 5), ("PER_BLOCK", 5)):
        monkeypatch.setattr(jaccard, name, most)
    broadcast, keep, held, plans = F.broadcast, jaccard.stored, [], []
    monkeypatch.setattr(F, "broadcast", lambda df: held.append(df.count()) or broadcast(df))
    monkeypatch.setattr(jaccard, "stored", lambda df, label, thin=1: plans.append(df._jdf.queryExecution().analyzed().toString()) or keep(df, label, thin))
    out = jaccard.link_components(spark.createDataFrame(texts, "doc_id long, text string"), 3, 90)
    assert {x.doc_id: (x.n_shingles, x.component_id) for x in out.collect()} == _links(texts, 3, 90)
    assert max(held, default=0) <= 3
    assert not any("InPandas" in p for p in plans) and any("FlatMapGroupsInArrow" in p for p in plans)


def test_long_runs_take_linear_time():
    import time

    model = pii.train()
    for text in ("7" * 400_000 + " @", "a" * 400_000 + " @ .", "1." * 8_000, "a@" * 20_000, "+1 " * 8_000):
        began = time.time()
        pii.find_spans(text, model)
        assert time.time() - began < 30


def test_a_sample_does_not_hide_what_its_patterns_cannot_see(spark):
    lines = [f'lorem {k} token = "{hashlib.sha1(str(k).encode()).hexdigest()}" dolor' for k in range(60)] + [f"call +1 (269) 555-{k:04} now" for k in range(60)]
    docs = spark.createDataFrame(list(enumerate(lines)), "doc_id long, text string")
    sample = pii.sample_texts(docs.repartition(7), 50)
    assert len(sample) == 50 and sample == pii.sample_texts(docs.repartition(3), 50)
    model = pii.train(sample)
    assert all("secret" in {k for _, _, k in pii.find_spans(t, model)[1]} for t in lines[:60])
    assert pii.find_spans("no 7536784127813051 card", model)[1] == []


def test_measures_against_brute_force(spark):
    r = random.Random(21)
    texts = ["".join(r.choices(["ab", "é", "日", "#", "$%", " ", "\n", "\t", "\x1c", "word ", "a b c d e f g h ", "\nline one\n"], k=r.randint(0, 60))) for _ in range(150)] + [None, "", "x " * 30_000]
    docs = spark.createDataFrame([(None if k % 40 == 9 else k, t, True) for k, t in enumerate(texts)], "doc_id long, text string, kept boolean")
    rows = quality.measure(docs).collect()
    want = Counter()
    for k, t in enumerate(texts):
        t = t or ""
        words = [w for w in __import__("re").split(r"[\x20\x09-\x0D]+", t) if w]
        seen, dups = set(), 0
        for line in t.split("\n"):
            if line.strip(" \t\n\x0b\x0c\r"):
                dups += line in seen
                seen.add(line)
        grams, marked = Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7)), set()
        for i in range(len(words) - 7):
            if grams[tuple(words[i : i + 8])] > 1:
                marked |= set(range(i, i + 8))
        failed = len(words) < 20 or 100 * len(marked) > 30 * len(words)
        want[None if k % 40 == 9 else k, len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in t), dups, len(marked), failed] += 1
    assert Counter((x.doc_id, x.n_words, x.word_chars, x.n_symbols, x.n_dup_lines, x.n_repeat_words, x.base_failed) for x in rows) == want
    assert not any(x.kept and x.base_failed for x in rows)


def test_pii(docs, nothing):
    model = pii.train()
    rows = {r.doc_id: r for r in pii.find(docs, model).collect()}
    assert rows[6].n_email == 1 and rows[6].n_phone == 1 and rows[2].spans == "" and rows[2].base_sha256 == hashlib.sha256(b"").hexdigest()
    masked = {r.doc_id: r.text for r in pii.mask(docs, model).collect()}
    assert masked[6] == "Mail me: <email> or <phone>." and masked[2] is None and masked[1] == DOCS[0][1]
    assert pii.find(nothing, model).count() == 0


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_odd_texts_have_the_librarys_ids(name):
    enc, r = TextEncoder(P.path(name)), random.Random(7)
    bits = [*map(chr, range(0x180)), *("the", " of", "ing", "'s", "  ", "\r\n", "–", "“", "日本", "٣", "<|endoftext|>")]
    texts = ["".join(r.choices(bits, k=r.randint(1, 30))) for _ in range(1500)] + ["x" + " \n" * 400 + "y", "ab" * 3000, "\n" * 499 + "z"]
    for t in texts:
        assert enc.encode(t).tolist() == enc.library.encode(t, add_special_tokens=False).ids, repr(t)


def test_values_come_back():
    r = np.random.default_rng(3)
    for n in (0, 1, 3, 4, 1000):
        v = (r.integers(0, 1 << 32, n) >> r.integers(0, 32, n)).astype(np.uint32)
        assert (token_files.unpack_values(*token_files.pack_values(v), n) == v).all()


def test_token_files(docs, nothing):
    path = P.path("byte_bpe_50k.json")
    lib, at = TextEncoder(path).library, 0
    got = {r.doc_id: r for r in token_files.write_and_read(docs, path, each=token_files.digests, schema=token_files.DIGESTS).collect()}
    for i, t in DOCS:
        ids = np.array(lib.encode(t or "", add_special_tokens=False).ids + [0], "<u4")
        assert (got[i].start, got[i].n_tokens, got[i].ids_crc32) == (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    assert token_files.write_and_read(nothing, path).count() == 0


def test_pipeline_of_odd_rows(spark, tmp_path):
    import corpus_pipeline

    r = random.Random(5)
    text = lambda: " ".join("".join(r.choices("abcdefghij", k=r.randint(3, 8))) for _ in range(60))
    clean = [text() for _ in range(12)]
    rows = [(k, t, "extra") for k, t in enumerate(clean)] + [(None, clean[0], "x"), (None, None, None), (100, clean[1], None), (100, clean[1], None), (101, "", ""), (102, " ".join(text() for _ in range(300)), "long")]
    schema = "doc_id long, text string, sequence_id string"
    spark.createDataFrame(rows, schema).repartition(4).write.parquet(str(tmp_path / "documents.parquet"))
    out = corpus_pipeline.run(spark, str(tmp_path)).collect()
    # brute force: rules on each text, the smallest id of each component, the library's ids cut into pieces
    kept = [(i, t) for i, t, _ in rows if quality.first_rejection(quality.Text(t), quality.RULES) is None]
    links = _links([(i, t) for i, t in kept if i is not None], 5, 80)
    stay = [(i, t) for i, t in kept if i is None or links[i][1] == i]
    lib, want = TextEncoder(P.path("word_bpe_49k.json")).library, Counter()
    for i, t in stay:
        n = len(lib.encode(t, add_special_tokens=False).ids) + 1
        for k in range(0, n, 2048):
            want[i, k // 2048, k, min(2048, n - k)] += 1
    assert Counter((x.doc_id, x.piece, x.start, x.length) for x in out) == want and (100, 0) not in {(x.doc_id, x.piece) for x in out}
    empty = tmp_path / "empty"
    spark.createDataFrame([], schema).write.parquet(str(empty / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(empty)).count() == 0


def test_pipeline(spark, tmp_path):
    import corpus_pipeline

    words = [f"word{chr(97 + k % 26)}{chr(97 + k // 26)}" for k in range(60)]
    clean = " ".join(words)
    rows = [(1, clean), (2, clean), (3, clean.replace("wordaa", "other")), (4, "short"), (5, " ".join(reversed(words)) + " jo@mail.example.com"), (6, None)]
    spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    out = {r.doc_id: r for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    assert set(out) == {1, 5}
    lib = TextEncoder(P.path("word_bpe_49k.json")).library
    assert out[5].length == len(lib.encode(" ".join(reversed(words)) + " <email>", add_special_tokens=False).ids) + 1
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, str(tmp_path))
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
