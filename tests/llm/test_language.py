"""Language labels against a plain Viterbi search and plain scores."""

import numpy as np

from packdex.llm import language_id as L

TEXTS = ["the cat sat on the mat", "der hund und die katze", "le chat est sur la table", "кошка сидит на столе", "собака и кошка дома", "the dog and the cat", "die sonne und der mond", "la lune et le soleil"]
LANGS = ["en", "de", "fr", "ru", "ru", "en", "de", "fr"]


def model(spark):
    rows = [(k, t, x) for k, (t, x) in enumerate(zip(TEXTS * 6, LANGS * 6))]
    return L.fit(spark.createDataFrame(rows, "doc_id bigint, text string, lang string"))


def plain(scores, penalty):
    n, k = scores.shape
    best, back = scores[0].copy(), []
    for t in range(1, n):
        step = np.maximum(best, best.max() - penalty)
        back.append([j if best[j] >= best.max() - penalty else int(best.argmax()) for j in range(k)])
        best = step + scores[t]
    out = [int(best.argmax())]
    for row in reversed(back):
        out.append(row[out[-1]])
    return out[::-1], best.max()


def test_best_labels_like_a_plain_search():
    rng = np.random.default_rng(4)
    for trial in range(60):
        sizes = rng.integers(0, 40, 6)
        text = np.repeat(np.arange(6), sizes)
        scores = rng.normal(0, 3, (len(text), 3))
        penalty = float(rng.uniform(0, 6))
        got = L.viterbi(scores, text, 6, penalty)
        for k in range(6):
            own = scores[text == k]
            if len(own):
                labels = got[text == k]
                value = own[np.arange(len(own)), labels].sum() - penalty * np.count_nonzero(np.diff(labels))
                assert abs(value - plain(own, penalty)[1]) < 1e-9, trial


def test_scripts_narrow_the_candidates(spark):
    m = model(spark)
    w, scores = L.scored(["кошка cat aкошка"], m)
    ru = m.languages.index("ru")
    assert (scores[0, [k for k in range(4) if k != ru]] == L.IMPOSSIBLE).all() and scores[1, ru] == L.IMPOSSIBLE and scores[2, ru] > L.IMPOSSIBLE


def test_spans_score_and_odd_texts(spark):
    rows = [(1, "the cat and the dog sat on the mat, кошка сидит на столе"), (2, None), (3, ""), (4, "12 ... !"), (None, "der hund und die katze"), (5, "der hund und die katze"), (5, "der hund und die katze")]
    docs = spark.createDataFrame([(*r, "x", 0.5) for r in rows], "doc_id bigint, text string, lang_pred string, score double")
    got = [(r.doc_id, r.lang_pred, round(r.score, 3), [tuple(s) for s in r.spans]) for r in L.identify(docs, model(spark)).collect()]
    by = {g[0]: g for g in got}
    assert len(got) == 7 and by[2][1:] == by[3][1:] == by[4][1:] == ("und", 0.0, [])
    assert [s[2] for s in by[1][3]] == ["en", "ru"] and by[1][3][0][0] == 0 and by[1][3][1][1] == len(rows[0][1])
    assert by[None][1] == by[5][1] == "de"
    none = docs.filter("false")
    assert L.identify(none, L.fit(none.withColumn("lang", docs.lang_pred))).count() == 0


def test_long_texts_in_parts(spark, monkeypatch):
    m, text = model(spark), " ".join(TEXTS * 40)
    whole = L.label_texts(m, [text, None, "der hund"])
    monkeypatch.setattr(L, "SLICE", 50)
    parts = L.label_texts(m, [text, None, "der hund"])
    assert all((whole[0][c] == parts[0][c]).all() for c in ("text", "start", "end", "letters")) and (whole[1] == parts[1]).all() and whole[2] == parts[2]
