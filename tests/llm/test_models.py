"""Language, toxicity and quality models: held-out behaviour on invented text, and the edges of their inputs."""

import numpy as np
import pyarrow as pa
import pytest

from pathfold.llm import langid, quality, toxicity

RNG = np.random.default_rng(2)
WORDS = {"en": "the of and with that this from have house water light over under people".split(), "de": "der die und mit dass dieses haus wasser licht nicht auch werden menschen".split()}


def prose(lang, n):
    return " ".join(RNG.choice(WORDS[lang], n)) + "."


def texts(values):
    return pa.array(values, pa.large_string())


def test_language_learns_and_rejects():
    sample = [(prose(x, 40), x) for x in ("en", "de") for _ in range(60)]
    model = langid.fit_languages(*map(list, zip(*sample, strict=True)))
    p = model.scores(texts([prose("en", 8), prose("de", 8), prose("de", 400), "", "12 34 !"]))
    assert [model.languages[k] for k in p[:3].argmax(axis=1)] == ["en", "de", "de"]
    assert np.allclose(p[3:], 0.5)
    assert langid.fit_languages([], []).languages == []


def test_language_frame(spark):
    docs = spark.createDataFrame([(1, prose("en", 30), "en", 7.0), (2, None, "de", 1.0), (3, "", None, 1.0), (4, "1234 --", None, 1.0), (5, prose("de", 3000), None, 1.0), (5, prose("de", 30), None, 1.0)], "doc_id long, text string, lang string, score double")
    model = langid.fit_languages([prose(x, 40) for x in ("en", "de") for _ in range(40)], ["en"] * 40 + ["de"] * 40)
    rows = sorted((r.doc_id, r.lang_pred, r.score) for r in langid.predict(docs, model).collect())
    assert [(i, x) for i, x, _ in rows] == [(1, "en"), (2, "und"), (3, "und"), (4, "und"), (5, "de"), (5, "de")]
    assert all(0 <= s <= 1 for *_, s in rows)
    assert langid.predict(docs.where("false"), model).count() == 0
    assert set(langid.predict(docs, model, ["score"], ("a", "b", "c")).columns) == {"doc_id", "score", "a", "b", "c"}


@pytest.fixture(scope="module")
def toxic_model():
    insults = ["blockhead", "numbskull", "dimwit"]
    clean = [prose("en", 60) for _ in range(300)]
    bad = [prose("en", 30) + " " + str(RNG.choice(insults)) + " " + prose("en", 30) for _ in range(150)]
    return toxicity.fit_toxicity(clean + bad, np.array([False] * 300 + [True] * 150))


def test_toxicity_tolerates_gaps(toxic_model):
    s = toxic_model.scores(texts([prose("en", 500), "you blockhead", "you b-l-o-c-k-h-e-a-d", "you b l o c k h e a d !", "such a blockxhead", "", "   "]))
    assert s[0] < 0.3 and min(s[1:5]) > 0.7 and max(s[5:]) < 0.3
    assert dict(toxic_model.sentences("All is well. What a numbskull!"))["What a numbskull!"] > 0.7


def test_toxicity_of_one_insult_in_a_very_long_text(toxic_model):
    assert toxic_model.scores(texts([prose("en", 30_000) + " dimwit " + prose("en", 30_000)]))[0] > 0.7


def plain_features(word, start, end):
    """All subsequences of three signs within five places of a marked word, with their weights, from the definition."""
    signs = [start, *word, end]
    out = {}
    for i in range(len(signs)):
        for j in range(i + 1, len(signs)):
            for k in range(j + 1, min(i + toxicity.REACH, len(signs))):
                key = (signs[i], signs[j], signs[k])
                out[key] = out.get(key, 0.0) + toxicity.DECAY ** (k - i)
    return out


def plain_kernel(x, y):
    a, b = (plain_features(w, "<", ">") for w in (x, y))
    norm = [np.sqrt(toxicity.DAMPING + sum(toxicity.DECAY ** (2 * s) * max(len(w) + 2 - s, 0) for s in range(2, toxicity.REACH) for _ in range(1, s))) for w in (x, y)]
    return sum(v * b.get(k, 0.0) for k, v in a.items()) / norm[0] / norm[1]


def test_kernel_equals_its_definition():
    words = ["blockhead", "blxockhead", "headblock", "a", "", "water", "wäter", "réeuxpa", "réeux", "übel"]
    got, rows, columns = toxicity.kernel(texts(words), texts(words))
    assert rows.tolist() == columns.tolist() == list(range(len(words)))
    assert np.allclose(got, [[plain_kernel(x, y) for y in words] for x in words])
    assert got[0, 1] > got[0, 2] > got[0, 5]


def test_long_words_keep_all_their_pieces():
    long = "x" * 30 + "blockhead" + "y" * 30
    _, _, bounds, _, owner = toxicity.subsequences(texts(["house", long]))
    assert owner.tolist() == [0] + [1] * toxicity.n_pieces(np.array([len(long) + 2]))[0] and len(bounds) == len(owner) + 1
    got, _, columns = toxicity.kernel(texts(["blockhead"]), texts([long]))
    assert got.shape == (1, len(columns)) and got.max() > 0.3


def test_collapsed_weights_equal_the_kernel_machine():
    marks, words = texts(["blockhead", "water", "übel", "x" * 40]), ["blockhead", "wasser", "", "x", "waterblock", "übelst"]
    _, _, columns = toxicity.kernel(texts([]), marks)
    alpha = RNG.normal(size=len(columns))
    model = toxicity.ToxicityModel(toxicity.collapse(marks, alpha), 0.25, np.zeros(3), 0.0)
    direct = toxicity.kernel(texts(words), marks)[0] @ alpha + 0.25
    assert np.allclose(model.word_values(texts(words)), direct, atol=1e-5)


def test_latin_letters_have_signs_of_their_own():
    letters = np.array([ord(c) for c in "abcdefghijklmnopqrstuvwxyzßàáâãäåæçèéêëìíîïðñòóôõöøùúûüýþÿ"])
    assert len(set(toxicity.signs(letters).tolist())) == len(letters) and toxicity.signs(np.array([0x4E00, 0x1F600])).max() < toxicity.SIGNS


def test_toxicity_finds_a_rarer_language():
    """Insults are stems with endings, dense in toxic texts; clean texts of both languages meet them by chance."""
    parts = "sel ver un ge lich keit heit ung ach tz pfe".split()
    german = lambda n: [str(RNG.choice(parts)) + str(RNG.choice(parts)) + str(RNG.choice(parts)) for _ in range(n)]
    insult = lambda: "achlich" + str(RNG.choice(parts))
    make = lambda bad: " ".join(german(60) + [insult() for _ in range(4 if bad else 0)])
    clean, bad = [prose("en", 60) for _ in range(300)] + [make(False) for _ in range(100)], [prose("en", 50) + " blockhead" for _ in range(60)] + [make(True) for _ in range(50)]
    model = toxicity.fit_toxicity(clean + bad, np.array([False] * len(clean) + [True] * len(bad)))
    found = model.scores(texts([make(True) for _ in range(40)])) >= 0.7
    wrong = model.scores(texts([make(False) for _ in range(100)] + [prose("en", 60) for _ in range(100)])) >= 0.7
    assert found.mean() >= 0.9 and wrong.mean() <= 0.06  # two of the stems meet by chance in about 5 % of the clean texts


def test_toxicity_without_both_labels():
    model = toxicity.fit_toxicity(["a b"], np.array([False]))
    assert model.scores(texts(["blockhead", ""])).max() < 0.1


def test_toxicity_frame(spark, toxic_model):
    docs = spark.createDataFrame([(1, "you dimwit"), (2, None), (3, ""), (1, "you dimwit")], "doc_id long, text string")
    got = sorted((r.doc_id, r.score >= 0.7) for r in toxicity.score_documents(docs, toxic_model).collect())
    assert got == [(1, True), (1, True), (2, False), (3, False)]


def test_quality_finds_noise():
    good = [prose("en", int(n)) for n in RNG.integers(20, 200, 200)]
    noisy = [prose("en", 60).upper().replace(" ", "!! ") for _ in range(40)] + [prose("en", 60).replace(" ", "*** ") for _ in range(40)]
    x = quality.features(texts(good + noisy))
    y = np.array([True] * len(good) + [False] * len(noisy))
    model = quality.fit_quality(x, y)
    fresh = model.scores(quality.features(texts([prose("en", 90), prose("en", 70).replace(" ", "*** "), prose("en", 70).upper().replace(" ", "!! ")])))
    assert fresh[0] > 0.7 and max(fresh[1:]) < 0.5 and len(model.pairs) == 5


def test_quality_edges():
    assert quality.features(texts(["", "\n\n", "a", "é" * 50_000])).shape == (4, len(quality.FEATURES))
    assert quality.features(texts([])).shape == (0, len(quality.FEATURES))
    one = quality.fit_quality(quality.features(texts(["a"])), np.array([True]))
    assert one.scores(quality.features(texts([""])))[0] > 0.9


def test_language_fit_holds_the_grams_of_a_few_words_at_a_time(monkeypatch):
    """Pipeline on check_h: the driver's memory followed the grams of all words of the sample at once."""
    from pathfold.llm import langid

    sizes, plain = [], langid.word_grams
    monkeypatch.setattr(langid, "CHUNK", 40)
    monkeypatch.setattr(langid, "word_grams", lambda words: (sizes.append(len(words)), plain(words))[1])
    texts = [f"wort{k} und satz{k % 7} der langen rede" if k % 2 else f"word{k} and phrase{k % 5} of the long speech" for k in range(200)]
    model = langid.fit_languages(texts, ["de" if k % 2 else "en" for k in range(200)])
    assert max(sizes) <= 40 and model.languages == ["de", "en"]
