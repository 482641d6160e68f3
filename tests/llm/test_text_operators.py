"""Piece codec, quality, pages, licences, toxicity, fingerprints."""

import hashlib
import math
import os
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from seqmine.llm import license_scan, page_diff, piece_codec, quality, spotsigs, toxicity
from seqmine.llm.html_blocks import blocks
from seqmine.llm.token_words import word_tokens

KIND = "doc_id long, text string"


@pytest.fixture(scope="module")
def model_path():
    from seqmine import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def test_pieces_equal_the_library(model_path):
    import sentencepiece

    library, mine = sentencepiece.SentencePieceProcessor(model_file=model_path), piece_codec.codec(model_path)
    rnd = random.Random(1)
    letters = "ab et \n▁the in{}\r;é😀()  "
    texts = ["", " ", "    ", " hello", "  a   b  ", "\n\n a\n", "▁x ▁▁ y", "日本語 \x00 \t\r\n\r\r", "a" * 50 + " " * 40 + "b", "</s> <unk> <0x41>", "é́ 😀😀"]
    texts += ["".join(rnd.choice(letters) for _ in range(rnd.randint(1, 60))) for _ in range(1500)]
    texts += ["".join(rnd.choice(mine.piece[300:]) for _ in range(rnd.randint(1, 12))).replace("▁", " ") for _ in range(1500)]
    for t in texts:
        ids = library.encode(t) + [2]
        assert mine.encode(t) == ids and mine.decode(ids) == library.decode(ids)
        assert mine.digests(t) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(library.decode(ids).encode()).hexdigest())


def test_pieces_of_documents(spark, model_path):
    got = piece_codec.encode_documents(spark.createDataFrame([(1, None), (2, ""), (None, "a b"), (3, "x" * 3000)], KIND), model_path).collect()
    assert [r["n_tokens"] for r in got if r["doc_id"] in (1, 2)] == [1, 1] and len(got) == 4
    assert piece_codec.encode_documents(spark.createDataFrame([], KIND), model_path).collect() == []
    twice = spark.createDataFrame([(7, "one two"), (7, "one two"), (None, None)], KIND).selectExpr("*", "1 AS n_tokens", "2 AS ids_sha256")
    a, b, c = sorted(map(tuple, piece_codec.encode_documents(twice, model_path).collect()), key=lambda r: -r[1])
    assert a == b and a[0] == 7 and c[:2] == (None, 1)


def test_token_groups_equal_the_library():
    from seqmine import _tokenizer_assets

    words = word_tokens(_tokenizer_assets.path("word_bpe_49k.json"))
    rnd = random.Random(4)
    for letters in ("ab é'sStTlLdDrRvVeEmM019 ²½µªºß×÷\x85\xa0\x1c\x00\t\n!?_-<|>İK漢ſÀÿ", "abÀÿ'sStTlLdDrRvVeEmM019 \x00\t!?_-<>|~"):
        texts = ["".join(rnd.choice(letters) for _ in range(rnd.randint(0, 30))) for _ in range(2000)]
        expected = [np.array(e.ids, "<u4").tobytes() for e in words.tokenizer.encode_batch(texts, add_special_tokens=False)]
        assert words.ids(texts) == expected


def labelled(spark):
    rnd = random.Random(2)
    prose = lambda: " ".join(rnd.choice("the river of a stone was green and they went home with bread in hand".split()) for _ in range(60))
    docs, labels = [], []
    for k in range(300):
        bad, toxic = k % 5 == 0, k % 7 == 0
        text = " ".join(rnd.choice(("FREE", "CLICK")) + "!!" for _ in range(60)) if bad else prose()
        if toxic:
            text += " you grobnik " + rnd.choice(("zurfa", "zurfel", "zurfon"))
        docs.append((k, text))
        labels.append((k, int(not bad), int(toxic)))
    docs += [(900, None), (901, ""), (None, prose()), (902, "!" * 20_000), (902, "!" * 20_000)]
    labels += [(903, None, None), (None, 1, 1)]
    return spark.createDataFrame(docs, KIND), spark.createDataFrame(labels, "doc_id long, quality int, toxic int"), {i: (q, t) for i, q, t in labels}


def test_quality(spark):
    docs, labels, truth = labelled(spark)
    got = quality.judge(docs, labels).collect()
    assert len(got) == docs.count()
    right = sum(r["kept"] == bool(truth[r["doc_id"]][0]) for r in got if r["doc_id"] in truth and r["doc_id"] is not None)
    assert right >= 297
    assert sorted(map(str, (r["kept"] for r in got))) == sorted(map(str, (r["kept"] for r in quality.judge(docs, labels).collect())))
    kept = quality.drop_rejected(docs.selectExpr("*", "1 AS y"), labels)
    assert kept.columns == ["doc_id", "text", "y"] and kept.where("doc_id is null").count() == 1
    assert quality.judge(docs.limit(0), labels).collect() == [] and all(r["kept"] for r in quality.judge(docs, labels.limit(0)).collect())


def brute_buckets(text):
    """Buckets of all n-grams, one after another in plain integers."""
    tokens = re.findall(r"\w+|[^\w\s]", text)
    shapes, words = [], []
    for k, t in enumerate(tokens):
        words.append(zlib.crc32(t.lower().encode()))
        if k and words[k] == words[k - 1]:
            shapes.append(zlib.crc32(b"<repeat>"))
        elif t.isupper() and len(t) > 1:
            shapes.append(zlib.crc32(b"X"))
        elif t.isdigit():
            shapes.append(zlib.crc32(b"9"))
        elif not t[0].isalnum():
            shapes.append(zlib.crc32(t.encode()))
        else:
            shapes.append(zlib.crc32((("X" if t[0].isupper() else "x") + str(min(len(t), 12) // 3)).encode()))
    codes = [3 * w for w in words] + [5 * a + 7919 * b for a, b in zip(words, words[1:], strict=False)]
    codes += [11 * a + 104729 * b for a, b in zip(shapes, shapes[1:], strict=False)] + [13 * a + 7907 * b + 15485863 * c for a, b, c in zip(shapes, shapes[1:], shapes[2:], strict=False)]
    return [(c * 0x9E3779B97F4A7C15 % 2**64) >> 50 for c in codes]


def test_quality_against_brute_force(spark):
    rnd = random.Random(8)
    words = "river stone green home bread The hand FREE 12 é , ! cash cash".split()
    docs = [(k, " ".join(rnd.choice(words[: 8 if k % 3 else 13]) for _ in range(rnd.randint(0, 40)))) for k in range(400)]
    labels = [(k, int(k % 3 != 0), 0) for k in range(0, 400, 2)]
    noise = {r[0]: r[1] for r in spark.createDataFrame(docs, KIND).selectExpr("doc_id", "(pmod(xxhash64(doc_id, 11), 4503599627370496) + 0.5) / 4503599627370496").collect()}
    found = {i: Counter(brute_buckets(t)) for i, t in docs}
    target, raw = Counter(), Counter()
    for i, c in found.items():
        raw += c
        if i % 2 == 0 and i % 3:
            target += c
    model = lambda c, b: math.log((c[b] + 1) / (c.total() + quality.BUCKETS))
    weight = {i: sum(n * (model(target, b) - model(raw, b)) for b, n in c.items()) for i, c in found.items()}
    marked = sorted((weight[i], q) for i, q, _ in labels)
    gains = [sum(q == 0 for _, q in marked[:k]) / sum(q == 0 for _, q in marked) - sum(q for _, q in marked[:k]) / sum(q for _, q in marked) for k in range(len(marked) + 1)]
    cut = next(k for k, g in enumerate(gains) if g >= max(gains) - 0.001)
    boundary = min(w for w, q in marked[cut:] if q)
    keys = {i: w - math.log(-math.log(float(noise[i]))) for i, w in weight.items()}
    k = sum(w >= boundary - 1e-9 for w in weight.values())
    expected = set(sorted(keys, key=keys.get)[-k:])
    got = quality.judge(spark.createDataFrame(docs, KIND), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")).collect()
    assert all(abs(r["log_weight"] - weight[r["doc_id"]]) < 1e-6 and abs(r["gumbel_key"] - keys[r["doc_id"]]) < 1e-6 for r in got)
    assert {r["doc_id"] for r in got if r["kept"]} == expected
    assert expected != {i for i, w in weight.items() if w >= boundary - 1e-9}  # the draw decides near the border


def test_gumbel_top_k(spark):
    rows = [(k, float(k % 3), 10) for k in range(2000)] + [(5, 2.0, 10)]
    got = quality.resample(spark.createDataFrame(rows, "doc_id long, log_weight double, n_grams long"), k=500).collect()
    kept = [r for r in got if r["kept"]]
    assert 500 <= len(kept) <= 501 and min(r["gumbel_key"] for r in kept) >= max(r["gumbel_key"] for r in got if not r["kept"])
    share = [sum(r["log_weight"] == w for r in kept) for w in (0.0, 1.0, 2.0)]
    assert share[0] < share[1] < share[2]  # likelier, not certain


def test_pages(spark):
    page = lambda body: f"<html><body><div>Menu one</div><div>Hello site</div>{body}<div>Contact us</div></body></html>"
    rows = [(1, "http://a.com/x/1", page("<p>alpha text")), (2, "http://a.com/x/2?q=1", page("<p>beta text")), (3, "https://a.com/x/3", page("<article><p>Menu one</p><p>g</article>"))]
    rows += [(4, "http://b.com/", page("<p>alone")), (5, None, None), (5, None, None), (6, "", "")]
    got = sorted((r["page_id"], r["text"], r["n_chars"]) for r in page_diff.extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect())
    assert got == [(1, "alpha text", 10), (2, "beta text", 9), (3, "Menu one\ng", 10), (4, "Menu one\nHello site\nalone\nContact us", 36), (5, "", 0), (5, "", 0), (6, "", 0)]
    assert page_diff.extract_main_text(spark.createDataFrame([], "page_id long, url string, html string")).collect() == []


def brute_pages(rows):
    """Main texts by definition: every page against the nearest distinct pages of its host, one after another."""
    read = {}
    for i, url, page in rows:
        host, path = page_diff.split_url(url or "")
        read[i] = (host, path, blocks(page or ""))
    out = {}
    for i, (host, path, mine) in read.items():
        lines = tuple(b.text for b in mine)
        kinds = {}
        for h, p, found in read.values():
            if h == host:
                t = tuple(b.text for b in found)
                kinds[t] = min(kinds.get(t, p), p)
        order = sorted(kinds, key=kinds.get)
        at, own = order.index(lines), kinds[lines]
        left, right = [*reversed(order[:at])][: page_diff.REACH], order[at + 1 :][: page_diff.REACH]
        like = lambda t: len(os.path.commonprefix([own, kinds[t]]))
        votes, met, seen = Counter(), 0, 0
        while (left or right) and met < page_diff.MEETINGS:
            other = left.pop(0) if left and (not right or like(left[0]) >= like(right[0])) else right.pop(0)
            seen += 1
            both = set(lines) & set(other)
            places = [k for k, x in enumerate(lines) if x in both]
            found = page_diff.common_lines([hash(lines[k]) for k in places], [hash(x) for x in other if x in both])
            met += bool(found)
            votes.update(places[k] for k in found)
        gone = {k for k, v in votes.items() if v >= min(page_diff.VOTES, seen)}
        article = any(b.content and not b.dropped for b in mine)
        out[i] = "\n".join(b.text for k, b in enumerate(mine) if not b.dropped and (b.content or (not article and k not in gone)))
    return out


def test_pages_against_brute_force(spark):
    rnd = random.Random(6)
    menus = [f"<div>{m}</div>" for m in ("Start here", "All topics", "Old news", "Write to us", "Imprint", "Terms of use")]
    rows = []
    for k in range(1150):
        body = f"<p>story {k} of {rnd.random()}</p>" + (f"<p>quoted {rnd.randint(0, 300)}</p>" if k % 3 else "")
        body = f"<article>{body}</article>" if k % 4 == 0 else body
        page = "".join(rnd.sample(menus, rnd.randint(0, 2))) + body + rnd.choice(menus)
        host = "big.org" if k < 900 else f"s{k % 40}.org"
        rows.append((k, f"http://{host}/{rnd.choice('abc')}/{k:04}", page))
    rows += [(2000 + k, f"http://big.org/b/copy{k}", rows[5][2]) for k in range(150)]  # more copies than are looked at
    expected = brute_pages(rows)
    before = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        for parts in (3, 17):
            spark.conf.set("spark.sql.shuffle.partitions", parts)
            got = page_diff.extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
            assert {r["page_id"]: r["text"] for r in got} == expected
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert sum(r["n_shared"] for r in got) > 1000 and all(r["n_lines"] >= r["n_shared"] + r["n_markup"] for r in got)


def test_pages_edge_cases(spark):
    rows = [(None, "http://a.com/x", "<p>one"), (1, "http://a.com/x", "<p>one"), (2, "http://a.com/x", "<p>" + "long text " * 40_000), (3, "::::", None)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 AS row", "2 AS page", "3 AS shared", "4 AS host")
    got = {r["page_id"]: r for r in page_diff.extract_main_text(df).collect()}
    assert [got[i]["n_chars"] for i in (None, 1, 2, 3)] == [3, 3, 10 * 40_000 - 1, 0]


def test_blocks_of_broken_pages():
    page = '<title>t</title><script>var a="</p>";</script><header>x</header><main><div class="ad">q<p>z</div><article><h1>T&eacute;</h1><p>a<br>b<p class=notice>n<p title="a>b">c &lt;d</article><div id="comments"><p>hey</div></main><footer>f'
    assert [b.text for b in blocks(page) if b.content and not b.dropped] == ["Té", "a b", "c <d"]
    assert [b.text for b in blocks("<p>open <b>bold<!-- never closed")] == ["open bold"]
    assert blocks("<style>p{}") == [] and [b.text for b in blocks("a < b & c <")] == ["a < b & c <"]


@pytest.mark.parametrize("seed", range(50))
def test_common_lines(seed):
    rnd = random.Random(seed)
    a, b = ([rnd.randint(0, 4) for _ in range(rnd.randint(0, 12))] for _ in range(2))
    best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            best[i + 1][j + 1] = best[i][j] + 1 if x == y else max(best[i][j + 1], best[i + 1][j])
    found, rest = page_diff.common_lines(a, b), iter(b)
    assert len(found) == best[-1][-1] and all(any(y == a[i] for y in rest) for i in found)


# Wordings that neither train nor calibrate the classifier.
UNSEEN = {
    "MIT": ("Available under the MIT license.", "This software is provided under the MIT License, see the file COPYING"),
    "Apache-2.0": ("Code samples are licensed under the Apache 2.0 License.", "Distributed under the Apache License, Version 2.0"),
    "GPL-3.0": ("It may be copied under the GNU General Public License, version 3 or later.",),
    "BSD": ("Redistributions in source and binary forms, with or without modification, are permitted under the BSD license.",),
    "CC-BY-NC": ("Photographs: Creative Commons Attribution-NonCommercial 4.0.",),
    "CC-BY-SA": ("Licensed under a Creative Commons Attribution-ShareAlike 4.0 license.",),
    "Proprietary": ("(c) 2018 The Company. All rights reserved.",),
}
CLEAN = ("The library opens to the public at nine.", "Her driving license expired.", "A general notice in the common room.", "The team shared its work without any fee.", "In 2020 version 4.0 was free.", "The rights were sold in all countries.")


def test_licences(spark):
    model = license_scan.train()
    for family, texts in license_scan.TEMPLATES.items():
        for t in texts:
            assert model.classify(t)[0::2] == (family, True)
    for t in (*license_scan.LOOKALIKES, *license_scan.APART_LOOKALIKES, *CLEAN, "", "the and of", "Permission"):
        assert model.classify(t)[0] == license_scan.UNKNOWN, t
    for wordings, recall in ((license_scan.HELD_APART, 0.7), (UNSEEN, 0.7)):  # measured figures are in the README
        given = [(f, model.classify(t)[0]) for f, texts in wordings.items() for t in texts]
        taken = [(f, g) for f, g in given if g != license_scan.UNKNOWN]
        assert all(f == g for f, g in taken) and len(taken) >= recall * len(given)
    rows = [(1, None), (2, "Some prose.\nReleased under the MIT License.\nmore"), (3, "x " * 9000 + "\nAll rights reserved."), (3, ""), (None, "All rights reserved.\n\nAll rights reserved.")]
    df = spark.createDataFrame(rows, KIND).selectExpr("*", "1 AS families", "2 AS probability")
    got = [(r["doc_id"], r["families"], r["n_confirmed"]) for r in license_scan.scan_documents(df, model).collect()]
    assert got == [(1, "", 0), (2, "MIT", 1), (3, "Proprietary", 1), (3, "", 0), (None, "Proprietary", 2)]
    assert license_scan.scan_documents(df.limit(0), model).collect() == []


def test_wrapped_licence_is_one_notice():
    model = license_scan.train()
    text = license_scan.TEMPLATES["MIT"][2].split()
    wrapped = "\n".join("# " + " ".join(text[k : k + 7]) for k in range(0, len(text), 7))
    assert [(f, ok) for f, _, ok in license_scan.notices(f"prose before\n\n{wrapped}\n\nprose after", model)] == [("MIT", True)]
    both = f"{wrapped}\n\nAll rights reserved.\nLicensed under CC BY 4.0."
    assert sorted(f for f, _, ok in license_scan.notices(both, model) if ok) == ["CC-BY", "MIT", "Proprietary"]


def test_licence_probabilities_against_brute_force():
    model, rnd = license_scan.train(), random.Random(3)
    words = [w for w in model.vocabulary if " " not in w] + "stone river 12 the of".split()
    for _ in range(200):
        text = " ".join(rnd.choice(words) for _ in range(rnd.randint(0, 25)))
        tokens = re.findall(r"[a-z0-9]+(?:[.\-][a-z0-9]+)*", text)
        seen = {w for w in tokens if w not in license_scan._STOP} | {f"{a} {b}" for a, b in zip(tokens, tokens[1:], strict=False) if not (a in license_scan._STOP and b in license_scan._STOP)}
        z = [float(model.bias[k]) + sum(float(model.weights[i][k]) for g, i in model.vocabulary.items() if g in seen) for k in range(len(model.families))]
        total = sum(math.exp(x - max(z)) for x in z)
        assert np.allclose(model.probabilities(license_scan.grams(license_scan.words_of(text))), [math.exp(x - max(z)) / total for x in z], atol=1e-4)


@pytest.mark.parametrize("seed", range(30))
def test_lexicon_matching_against_brute_force(seed):
    rnd = random.Random(seed)
    bit = lambda a, b: re.sub(r"(.)\1\1+", r"\1", "".join(rnd.choice("abc") for _ in range(rnd.randint(a, b))))
    entries = {f" {bit(2, 4)}" + rnd.choice(("", " ")): rnd.random() * 5 for _ in range(rnd.randint(0, 12))}
    exceptions = tuple({f"{bit(1, 3)} {bit(1, 3)}" for _ in range(rnd.randint(0, 6))})
    lex = toxicity.Lexicon(entries, exceptions).ready()
    for _ in range(60):
        words = [bit(1, 6) for _ in range(rnd.randint(0, 25))]
        spared = {k + d for k in range(len(words) - 1) if f"{words[k]} {words[k + 1]}" in exceptions for d in (0, 1)}
        total, hits = Counter(), 0
        for k, w in enumerate(words):
            fits = [e for e in entries if (e[1:-1] == w if e.endswith(" ") else w.startswith(e[1:]))]
            if fits and k not in spared:
                total[w, entries[max(fits, key=len)]] += 1
                hits += 1
        got = lex.measure(rnd.choice((" ", "  ", "\n")).join(words))
        assert got[1:] == (hits, len(words)) and abs(got[0] - sum(x * (1 + math.log(n)) for (_, x), n in total.items())) < 1e-9


def test_lexicon_entries_are_not_fragments():
    """A stem has to stand for several words of its own; common words that begin alike stay clean."""
    words = {"worthless": (40, 0), "word": (0, 30), "world": (1, 40), "worth": (1, 10)}
    words |= {f"zurf{x}": (4, 0) for x in ("a", "el", "on", "ig", "en")} | {"plaintext": (30, 400), "plain": (3, 500), "rarely": (3, 0)}
    entries = toxicity.choose_entries(words, 5_000, 100_000)
    assert set(entries) == {" worthless ", " zurf"}
    lex = toxicity.Lexicon(entries, (), (-6.0, 4.0, 1.0, 1.0)).ready()
    assert lex.score(lex.measure("The world of words is wonderful, worry about worship")) < 0.5 < lex.score(lex.measure("a worthless zurfling"))


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.01"), reason="needs the given tables")
def test_toxicity_of_everyday_texts(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    lex = toxicity.fit(docs, labels).ready()
    for t in ("The world of words is wonderful, worry about worship", "Good morning, see you at the station.", "La ville est belle", "Wir gehen nach Hause", "", "12 + 3 = 15"):
        assert lex.score(lex.measure(t)) < 0.5, t


def test_toxicity_exceptions_are_learned(spark):
    rnd = random.Random(9)
    plain = ["".join(rnd.choice("adeinorst") for _ in range(6)) for _ in range(400)]
    prose = lambda n: [rnd.choice(plain) for _ in range(n)]
    docs = [(k, " ".join(prose(20) + (["blorf"] if k % 2 else ["the", "blorf", "lamp"] if k % 20 == 0 else []) + prose(20))) for k in range(600)]
    labels = [(k, 1, k % 2) for k in range(600)]
    kinds = (spark.createDataFrame(docs, KIND), spark.createDataFrame(labels, "doc_id long, quality int, toxic int"))
    lex = toxicity.fit(*kinds)
    assert "blorf lamp" in lex.exceptions
    assert lex.ready().measure("buy the Blorf lamp")[1] == 0 and lex.measure("dear Blorf")[1] == 1
    extra = kinds[0].selectExpr("*", "1 AS y", "2 AS entry", "3 AS score").limit(5)
    assert toxicity.score_documents(extra, lex).count() == 5


def test_toxicity(spark):
    docs, labels, truth = labelled(spark)
    lexicon = toxicity.fit(docs, labels)
    assert " grobnik " in lexicon.entries and any(e.startswith(" zurf") and not e.endswith(" ") for e in lexicon.entries)
    got = {r["doc_id"]: r for r in toxicity.score_documents(docs, lexicon).collect()}
    assert all(got[i]["predicted"] == t for i, (_, t) in truth.items() if i in got and t is not None and i is not None)
    assert got[900]["score"] == got[901]["score"] < 0.5 and got[None]["held_out"] is False
    lex = toxicity.Lexicon(lexicon.entries, ("grobnik soup",), lexicon.link).ready()
    assert lex.measure("a grobnik!")[1] == lex.measure("a gr0bn1k")[1] == lex.measure("a grоbnik")[1] == lex.measure("a gr-ob-nik")[1] == lex.measure("grooooobnik")[1] == 1
    assert lex.measure("hot grobnik soup")[0] == 0
    assert toxicity.fit(docs, labels.limit(0)).entries == {} and toxicity.score_documents(docs.limit(0), lexicon).collect() == []


def brute_fingerprints(rows):
    rows, made, out = sorted(rows, key=lambda r: -r[0]), spotsigs.SpotSigs(), {}
    for k, (i, t) in enumerate(rows):
        following = rows[(k + 1) % len(rows)][1]
        gone = len(t) // 3
        edited = t[: len(t) - gone] + following[:gone]
        a, b, c = map(made.signatures, (t, edited, following))
        out[i] = (len(t), hashlib.sha256(edited.encode()).hexdigest(), spotsigs.render(a), spotsigs.render(b), spotsigs.likeness(a, b), spotsigs.likeness(a, c))
    return out


def brute_signatures(text):
    """Numbered chains (anchor, content words) by the rule, with words instead of hashes."""
    words = [w for w in ("".join(c for c in x.lower() if c.isalnum()) for x in text.split()) if w]
    found, last = [], -1
    for k, w in enumerate(words):
        common = w in spotsigs.ANCHORS
        if common:
            last = k
        if common or k - last > spotsigs.GAP:
            after = [x for x in words[k + 1 :] if x not in spotsigs.ANCHORS][: spotsigs.CHAIN]
            if len(after) == spotsigs.CHAIN:
                found.append((w, *after))
    if not found:
        found = [("", words[k], words[min(k + 1, len(words) - 1)]) for k in range(max(1, len(words) - 1))] if words else []
    seen = Counter()
    out = set()
    for f in found:
        out.add((f, seen[f]))
        seen[f] += 1
    return out


@pytest.mark.parametrize("seed", range(20))
def test_signatures_against_brute_force(seed):
    rnd, made = random.Random(seed), spotsigs.SpotSigs()
    letters = "the of is on River stone, bread x1 & || 漢字 Green lamp door roof wall hill tree".split()
    texts = [" ".join(rnd.choice(letters if rnd.random() < 0.6 else letters[4:]) for _ in range(rnd.randint(0, 60))) for _ in range(25)] + ["", "the", "stone", "the of is"]
    brute = [brute_signatures(t) for t in texts]
    mine = [made.signatures(t) for t in texts]
    assert [len(m) for m in mine] == [len(b) for b in brute]
    for i in range(len(texts)):
        for j in range(i):
            union = brute[i] | brute[j]
            assert spotsigs.likeness(mine[i], mine[j]) == (len(brute[i] & brute[j]) / len(union) if union else 1.0)


def test_fingerprints(spark):
    rnd = random.Random(6)
    rows = [(rnd.randrange(10**6), " ".join(rnd.choice("the of river stone bread and Haus der 漢字 | && x1".split()) for _ in range(rnd.randint(0, 80)))) for _ in range(150)]
    rows = list(dict(rows).items())
    got = {r["doc_id"]: tuple(r)[1:] for r in spotsigs.fingerprint_with_next(spark.createDataFrame(rows, KIND)).collect()}
    assert got == brute_fingerprints(rows)
    few = [(1, None), (2, ""), (2, ""), (None, "the x y")]
    assert len(spotsigs.fingerprint_with_next(spark.createDataFrame(few, KIND).selectExpr("*", "1 AS key", "2 AS bucket")).collect()) == 4
    long = spotsigs.fingerprint_with_next(spark.createDataFrame([(1, "the river stone bread " * 200_000), (2, "the x")], KIND)).collect()
    assert sorted(r["n_chars"] for r in long) == [5, 22 * 200_000]
    one = spotsigs.fingerprint_with_next(spark.createDataFrame([(5, "the green river")], KIND)).first()
    assert one["near_next"] == 1.0 and spotsigs.fingerprint_with_next(spark.createDataFrame([], KIND)).collect() == []
    a, b = spotsigs.parse(one["fingerprint"]), np.zeros(0, np.uint32)
    assert spotsigs.likeness_at_least(a, a, 0.75) and not spotsigs.likeness_at_least(a, b, 0.75)
    assert set(spotsigs.size_bands(100, 0.75)) & set(spotsigs.size_bands(76, 0.75))
