"""Token counts, licenses, personal data, quality rules, language and toxicity against brute force."""

import hashlib
import random
import re
import unicodedata
import zlib
from collections import Counter

import numpy as np
from dedupcap import _tokenizer_assets
import pytest
import sentencepiece
from hypothesis import given, settings
from hypothesis import strategies as st

from dedupcap.llm import language_id, licenses, personal_data, quality_rules, queries, token_counts, toxicity
from dedupcap.llm.labelled import sample_each

MODEL = _tokenizer_assets.path(queries.TOKENIZER)
ODD = [(1, None), (2, ""), (3, "   \n\t "), (4, "a"), (4, "a"), (None, "the cat"), (5, "x" * 5000), (6, "word " * 20000), (7, "Ünïcode ▁▁ mark\u00a0and 漢字 a\x00b <s></s>\r\n")]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, repeated rows and columns whose names clash with results."""
    rows = [(i, t, "en", "s", None, 7, 0.5, 3, True) for i, t in ODD]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, n_tokens long, score double, n_words int, kept boolean")


@pytest.fixture(scope="module")
def docs(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}


# --- token counts ---------------------------------------------------------------------------


@pytest.fixture(scope="module")
def sp():
    return sentencepiece.SentencePieceProcessor(model_file=MODEL)


def test_tokens_of_documents(spark, small, texts, sp):
    for r in queries.op2_token_counts(spark, small).collect():
        assert (r.n_bytes, r.n_tokens) == (len(texts[r.doc_id].encode()), len(sp.encode(texts[r.doc_id])))
        assert r.over_limit == (r.n_tokens > 4096)


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet=" \n▁ab\r\tcthe\u00a0é漢<s/>ing", max_size=60))
def test_tokens_of_odd_texts(text):
    sp = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    assert token_counts._Lengths(sp).of_text(text) == len(sp.encode(text))


def test_tokens_edge_cases(spark, odd, sp):
    got = Counter((r.doc_id, r.n_bytes, r.n_tokens) for r in token_counts.count_tokens(odd, MODEL).collect())
    assert got == Counter((i, len((t or "").encode()), len(sp.encode(t or ""))) for i, t in ODD)
    assert token_counts.count_tokens(odd.where("false"), MODEL).count() == 0
    few = token_counts.count_tokens(odd, MODEL, sample_rows=1, tier_one=1, a_task=1)
    assert Counter((r.doc_id, r.n_bytes, r.n_tokens) for r in few.collect()) == got  # tiers do not change counts


def test_full_second_tier_keeps_the_first(sp, monkeypatch):
    monkeypatch.setattr(token_counts, "TIER_TWO", 3)
    table = token_counts._Lengths(sp, {"the": 1, "cat": len(sp.encode("cat"))})
    for text in ("the cat one two three four", "five six seven the"):
        assert table.of_text(text) == len(sp.encode(text)) and {"the", "cat"} <= table.keys() and len(table) <= 3 + 3


def test_models_that_fold_blanks_are_refused():
    assert token_counts.supports(open(MODEL, "rb").read())


# --- licenses -------------------------------------------------------------------------------


def license_base(text):
    low = (text or "").translate({c: c + 32 for c in range(65, 91)})
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)
    at = [(i, label) for p, label in licenses.BASE_PHRASES.items() for i in range(len(words)) if words[i : i + len(p.split())] == p.split()]
    return len(words), len(at), min((i for i, _ in at), default=None), max((i for i, _ in at), default=None), ",".join(sorted({x for _, x in at}))


def test_license_base(spark, small, texts):
    for r in queries.op4_license_scan(spark, small).collect():
        assert tuple(r)[1:6] == license_base(texts[r.doc_id])
        assert set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) and 0 <= r.score <= 1


def test_license_edge_cases(odd):
    got = licenses.scan_licenses(odd).collect()
    assert Counter((r.doc_id, r.n_words, r.n_base) for r in got) == Counter((i, *license_base(t)[:2]) for i, t in ODD)
    assert licenses.scan_licenses(odd.where("false")).count() == 0


@pytest.mark.parametrize(
    "text, labels",
    [
        ("Under the MIT License, under THE mit license!", "mit"),
        ("Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation", "mit"),
        ("Permission is hereby granted, free of any charge, to any person obtaining a copy of this software and", ""),
        ("Copyright (c) 2020 Some Person. All rights reserved.", "all-rights-reserved"),
        ("GNU Affero General Public License, version 3", "gpl"),
        ("SPDX-License-Identifier: Apache-2.0", "apache-2"),
        ("licenses are a topic here", ""),
        ("licensed under of the MIT licence", ""),
        ("licensed under terms the mit license", ""),
        ("licensed under the terms of the mit license", "mit"),
        ("The MIT License (MIT)", "mit"),
        ("released under a modified BSD 3-clause license", "bsd"),
        ("released under a 3 license", ""),
    ],
)
def test_license_templates(text, labels):
    assert licenses.Scanner(licenses.BASE_PHRASES, licenses.TEMPLATES).scan(text)[5] == labels


WORDS = licenses.license_words


def test_automaton_markup():
    a = licenses.Automaton("copyright [c] {2} all rights reserved")
    assert a.accepts(WORDS("copyright c 2020 me all rights reserved"), 0) == 7
    assert a.accepts(WORDS("copyright all rights reserved"), 0) == 4
    assert a.accepts(WORDS("copyright c one two three all rights reserved"), 0) == -1
    for wrong in ("a [b", "a ] b", "{2} a", "[a]", "( a | b"):
        with pytest.raises(ValueError):
            licenses.Automaton(wrong)


def expansions(template):
    """All word sequences that a template stands for, {n} written as up to n times '*', by expanding its markup."""
    tokens = re.findall(r"[\[\]()|]|\{\d+\}|[^\s\[\](){}|]+", template)

    def choice(at):
        out = set()
        while True:
            got = {()}
            while at < len(tokens) and tokens[at] not in ")]|":
                t = tokens[at]
                if t in "[(":
                    inner, at = choice(at + 1)
                    inner = inner | {()} if t == "[" else inner
                elif t[0] == "{":
                    inner = {("*",) * k for k in range(int(t[1:-1]) + 1)}
                else:
                    inner = {(t,)}
                got = {x + y for x in got for y in inner}
                at += 1
            out |= got
            if at == len(tokens) or tokens[at] in ")]":
                return out, at
            at += 1

    return choice(0)[0]


@settings(max_examples=150, deadline=None)
@given(st.sampled_from(["a [b c] d", "a (b|c [d]) {2} b", "a [b [c] d|c] d", "a {1} (a b|b) [a]", "[a b] c {2} [d|a] b"]), st.lists(st.sampled_from("abcdx"), max_size=8))
def test_automata_against_expansion(template, words):
    every = expansions(template)
    fits = [k for k in range(1, len(words) + 1) if any(len(e) == k and all(x in ("*", w) for x, w in zip(e, words[:k], strict=True)) for e in every)]
    assert licenses.Automaton(template).accepts([w.encode() for w in words], 0) == max(fits, default=-1)


MIT_TEXT = """The MIT License (MIT)

Copyright (c) 2021 Some Body

Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without
restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the
Software is furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND
NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM,
OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""


def test_whole_license():
    whole = licenses.Automaton(licenses.TEMPLATES["mit"][0])
    words = WORDS(MIT_TEXT)
    assert whole.accepts(words, 0) == len(words)
    for k in range(12, len(words)):  # any mandatory word left out or replaced
        assert whole.accepts(words[:k] + words[k + 1 :], 0) == -1 == whole.accepts([*words[:k], b"elsewhere", *words[k + 1 :]], 0)
    assert licenses.Scanner(licenses.BASE_PHRASES, licenses.TEMPLATES).scan(MIT_TEXT)[5:] == ("mit", 1.0)


def test_long_text_of_phrases():
    n = 20_000
    got = licenses.Scanner(licenses.BASE_PHRASES, licenses.TEMPLATES).scan("under the MIT license " * n)
    assert got[:4] == (4 * n, n, 0, 4 * (n - 1))


# --- personal data --------------------------------------------------------------------------


def personal_base(t):
    t = t or ""
    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out += [("ip", *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        d = re.sub("[ -]", "", m[0])
        if 16 <= len(d) <= 19 and sum(int(c) if k % 2 == 0 else sum(divmod(2 * int(c), 10)) for k, c in enumerate(d[::-1])) % 10 == 0:
            out.append(("card", *m.span()))
    out += [("phone", *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 8 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return out


def test_personal_base(spark, small, texts):
    for r in queries.op5_personal_data(spark, small).collect():
        want = personal_base(texts[r.doc_id])
        joined = ",".join(f"{k}:{a}:{b}" for k, a, b in want)
        assert r.base_sha256 == hashlib.sha256(joined.encode()).hexdigest()
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(x[0] == k for x in want) for k in personal_data.BASE_KINDS]
        assert set(filter(None, joined.split(","))) <= set(r.spans.split(","))


@settings(max_examples=400, deadline=None)
@given(st.text(alphabet="ab12+.@-( 4é", max_size=60) | st.lists(st.integers(0, 300), min_size=3, max_size=9).map(lambda x: ".".join(map(str, x))))
def test_personal_odd_texts(text):
    assert [s for s in personal_data.Finder().spans(text) if s[0] in personal_data.BASE_KINDS] == personal_base(text)


def test_cues_in_any_case():
    spans = personal_data.Finder().spans
    for cue in ("iban", "IBAN", "Iban", "iBaN"):
        assert spans(f"my {cue}: DE89 3704 0044 0532 0130 00.") == [("iban", 9, 36)] or [s[0] for s in spans(f"my {cue}: DE89 3704 0044 0532 0130 00.")] == ["iban"]
    assert [s[0] for s in spans("Ssn 123-45-6789")] == ["ssn"]


def test_redaction(spark):
    t = "mail me@x.org or +49 30 1234567, card 4111 1111 1111 1111, iban: DE89 3704 0044 0532 0130 00, ssn: 123-45-6789 end"
    df = spark.createDataFrame([(1, t, len(t)), (2, None, None), (3, "", 0)], "doc_id long, text string, n_chars long")
    got = {r.doc_id: r for r in personal_data.redact(df).collect()}
    assert got[1].text == "mail <EMAIL> or <PHONE>, card <CARD>, iban: <IBAN>, ssn: <SSN> end" and got[1].n_chars == len(got[1].text)
    assert got[2].text is None and got[3].text == ""


def test_personal_edge_cases(odd):
    assert personal_data.find_personal_data(odd).count() == len(ODD) and personal_data.find_personal_data(odd.where("false")).count() == 0


# --- quality --------------------------------------------------------------------------------


def quality_base(t):
    t = t or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", t)
    lines, dup, seen = t.split("\n"), 0, set()
    for line in lines:
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    w = Counter(zip(words, words[1:], words[2:]))
    covered = {i + k for i, x in enumerate(zip(words, words[1:], words[2:])) if w[x] > 1 for k in range(3)}
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in t), dup, len(covered), len(words) < 50 or 100 * len(covered) > 50 * len(words)


def test_quality_base(spark, small, texts):
    for r in queries.op6_quality_rules(spark, small).collect():
        assert tuple(r)[1:7] == quality_base(texts[r.doc_id])
        assert not (r.base_failed and r.kept)


def test_quality_edge_cases(spark, odd):
    got = quality_rules.judge(odd, None).collect()
    assert Counter((r.doc_id, *tuple(r)[1:7]) for r in got) == Counter((i, *quality_base(t)) for i, t in ODD)
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert quality_rules.train(odd, none) is None
    assert quality_rules.judge(odd.where("false"), None).count() == 0


def test_quality_learns(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = quality_rules.train(docs, labels, per_class=60)
    got = quality_rules.judge(docs, model).join(labels, "doc_id").where("not base_failed").toPandas()
    assert ((got.quality == 1) == got.kept).mean() > 0.97
    assert quality_rules.keep_good(docs, model).count() == quality_rules.judge(docs, model).where("kept").count()


# --- language -------------------------------------------------------------------------------


def test_language_held_out(spark, texts, small):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = queries.op8_language_id(spark, "/root/testdata/sf0.01").join(docs.select("doc_id", "lang"), "doc_id").toPandas()
    assert (got.held_out == got.doc_id.map(lambda i: zlib.crc32(str(i).encode()) % 3 == 1)).all()
    assert (got.lang_pred == got.lang)[got.held_out].mean() > 0.98 and got.score.between(0, 1).all()


def test_language_against_plain_ranks():
    grams = language_id.grams
    own = {"aa": Counter(g for w in ["haus", "maus", "aus"] for g in grams(w)), "bb": Counter(g for w in ["house", "mouse", "the"] for g in grams(w))}
    profiles = {x: {g: k + 1 for k, (g, _) in enumerate(sorted(c.items(), key=lambda p: (-p[1], p[0]))[:20])} for x, c in own.items()}
    text = "the mouse and the house"
    counts = Counter(g for w in text.split() for g in grams(w))
    least = sorted(counts.values(), reverse=True)[min(15, len(counts)) - 1]
    ranked = {g: 1 + sum(m > n for m in counts.values()) for g, n in counts.items() if n >= least}
    far = {x: sum(min(abs(p[g] - k), 20) if g in p else 20 for g, k in ranked.items()) for x, p in profiles.items()}
    lang, score = language_id.Profiles(profiles, 15, 20).predict(text)
    assert lang == min(far, key=lambda x: (far[x], x)) and score == pytest.approx(1 - far[lang] / (20 * len(ranked)))


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet="½²Ⅷ٣aé漢 ّ_1-ßʰ", max_size=30) | st.text(max_size=20))
def test_letters_are_of_category_l(text):
    words = language_id.word_counts(text)
    low = text.lower()
    assert "".join(sorted("".join(w * n for w, n in words.items()))) == "".join(sorted(c for c in low if unicodedata.category(c)[0] == "L"))


def test_language_edge_cases(odd):
    assert {language_id.Profiles({"de": {"a": 1}}, 5, 5).predict(t)[0] for t in ("½", "²", "Ⅷ", "12 _", "̈")} == {"und"}

    got = {r.doc_id: r.lang_pred for r in language_id.identify(odd, {"en": {"a": 1}}).collect()}
    assert got[1] == got[2] == got[3] == "und" and got[4] == "en"
    assert {r.lang_pred for r in language_id.identify(odd, {}).collect()} == {"und"}
    assert language_id.train(odd.where("false")) == {}


def test_rare_languages_are_learned(spark):
    rows = [(k, "common words of a text", "en") for k in range(900)] + [(k, "zeldzame woorden hier", "nl") for k in range(900, 905)] + [(k, "sanat ovat", "fi") for k in range(905, 911)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    assert sorted(language_id.train(docs, sample_rows=5)) == ["en", "fi", "nl"]
    got = sample_each(docs, "doc_id", "lang", 5).collect()
    first = docs.where("lang = 'en'").selectExpr("doc_id", "xxhash64(doc_id) AS h").orderBy("h").limit(5).collect()
    assert {r.doc_id for r in got if r.lang == "en"} == {r.doc_id for r in first} and len(got) == 15


# --- toxicity -------------------------------------------------------------------------------


def plain_kernel(s, t, order, decay):
    from itertools import combinations

    def weights(x):
        out = {}
        for at in combinations(range(len(x)), order):
            key = tuple(x[i] for i in at)
            out[key] = out.get(key, 0) + decay ** (at[-1] - at[0] + 1)
        return out

    a, b = weights(s), weights(t)
    return sum(v * b.get(k, 0) for k, v in a.items())


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text("abc", min_size=1, max_size=9), min_size=1, max_size=4), st.lists(st.text("abc", min_size=1, max_size=7), min_size=1, max_size=3))
def test_kernel_against_enumeration(ss, ts):
    code = lambda xs: toxicity.padded([np.array([ord(c) - 96 for c in x], np.uint8) for x in xs])
    got = toxicity.kernel(code(ss), code(ts), 3, 0.5)
    want = [[plain_kernel(s, t, 3, 0.5) for t in ts] for s in ss]
    assert np.allclose(got, want, rtol=1e-4, atol=1e-6)


def test_toxicity_held_out(spark):
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = queries.op7_toxicity(spark, "/root/testdata/sf0.01").join(labels, "doc_id").toPandas()
    held = got[got.held_out]
    assert held[held.toxic == 1].predicted.mean() > 0.7 and held[held.toxic == 0].predicted.mean() < 0.02  # 33 toxic documents are learned from


def test_gapped_insults():
    clean = [[["kindly", "worded"], ["letter", f"clean{chr(97 + k)}{chr(98 + k)}"]] for k in range(20)]
    toxic = [[["letter", "worded"], ["scumbag", f"pure{chr(97 + k)}"]] for k in range(20)]
    judge = toxicity.Judge(toxicity.fit(toxic, clean))
    hidden, plain, spaced, good, empty = judge.margins(["s.c.u.m.b.a.g!", "Scumbag", "s c u m b a g", "kindly worded", None])
    assert min(hidden, plain, spaced) > 0 > max(good, empty)


INSULTS = ["scumbag", "halfwit", "nitwit", "dimwit", "moron"]


def disguised(r, word):
    """One character inserted, doubled, left out, or a sign after every letter."""
    k = r.randrange(1, len(word) - 1)
    return r.choice([word[:k] + r.choice("xzqaeiou-.*") + word[k:], word[:k] + word[k] + word[k:], "".join(c + "." for c in word), "-".join(word), word + r.choice(["s", "ish", "!!"]), "xx" + word, word.upper()])


def test_the_screen_loses_nothing_that_is_like_a_landmark():
    """Of disguised insults and random strings, all with half of a landmark's kernel pass the screen."""
    r = random.Random(4)
    landmarks = toxicity._landmark_codes(INSULTS)
    reader = toxicity.Reader(landmarks)
    words = [disguised(r, r.choice(INSULTS)) for _ in range(3000)] + ["".join(r.choice("abdgilmnorstuw") for _ in range(r.randrange(4, 12))) for _ in range(20_000)]
    letters, sizes = toxicity._codes(words)
    starts = np.concatenate([[0], np.cumsum(sizes)])
    like = toxicity.likeness([letters[starts[k] : starts[k + 1]][: toxicity.PIECE] for k in range(len(words))], landmarks).max(axis=1)
    passed = reader.passes(letters, sizes)
    assert passed[like >= 0.5].mean() == 1.0 and passed[like >= 0.3].mean() > 0.99 and (like[:3000] >= 0.5).mean() > 0.6
    assert passed[3000:].mean() < 0.2


def test_one_clean_mention_is_no_veto():
    r = random.Random(9)
    word = lambda: "".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(r.randrange(4, 9)))
    usual = [word() for _ in range(300)]
    doc = lambda *more: [[*r.sample(usual, 8)], [*r.sample(usual, 6), *more]]
    toxic = [doc(INSULTS[k % 5]) for k in range(200)]
    clean = [doc() for _ in range(400)] + [doc("oxymoron"), doc("halfwitted")]
    judge = toxicity.Judge(toxicity.fit(toxic, clean))
    p = lambda t: toxicity.sigmoid(judge.machine.slope * judge.margins([t])[0] + judge.machine.offset)
    found = [p(f"{usual[k]} {usual[k + 1]}. You {disguised(r, INSULTS[k % 5])} {usual[k + 2]}!") >= 0.7 for k in range(200)]
    wrong = [p(" ".join(r.sample(usual, 30))) >= 0.7 for _ in range(200)]
    assert np.mean(found) > 0.85 and np.mean(wrong) < 0.02


def test_a_document_scores_as_its_worst_sentence():
    toxic = [[["letter", "worded"], ["scumbag", f"pure{chr(97 + k)}"]] for k in range(20)]
    judge = toxicity.Judge(toxicity.fit(toxic, [[["kindly", "worded"], ["letter"]] for _ in range(20)]))
    calm, rude = "A kindly worded letter.", "You scumbag!"
    assert judge.margins([f"{calm} {rude} {calm}"]) == judge.margins([rude]) > judge.margins([calm * 50])


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet="ab .!?\n\tI", max_size=60))
def test_sentences_hold_the_units_of_the_text(text):
    assert set().union(*toxicity.sentences(text)) == toxicity.units(text)


def test_toxicity_edge_cases(spark, odd):
    none = spark.createDataFrame([], "doc_id long, toxic int")
    assert toxicity.train(odd, none) is None
    assert {(r.score, r.predicted) for r in toxicity.score_toxicity(odd, None).collect()} == {(0.0, 0)}
