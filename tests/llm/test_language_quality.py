"""Held-out accuracy on the given tables, and the defined results of odd rows."""

import numpy as np
import pytest
from blockfold.llm import langid, quality

SF = "/root/testdata/sf0.01"


def grams_by_hand(text, dims):
    """Letter bigrams and trigrams of one text, runs of anything else as one blank, one gram at a time."""
    code, out = [], np.zeros(dims, int)
    for ch in (" " if x == "\x00" else x for x in text.lower() + " "):
        c = ord(ch) if langid._LETTER.match(ch) else 32
        if c != 32 or not code or code[-1] != 32:
            code.append(c)
    for n in (2, 3):
        for i in range(len(code) - n + 1):
            g = 0
            for c in code[i : i + n]:
                g = g << 21 | c
            h = (g & 2**64 - 1 ^ (g & 2**64 - 1) >> 29) * 0x9E3779B97F4A7C15 % 2**64
            out[h >> 64 - dims.bit_length() + 1] += 1
    return out


def test_gram_counts_brute():
    texts = ["Ab, c\x00d", "", "éß 日本", "...", "the cat, the hat "]
    for one in ([t] for t in texts):
        assert (langid.gram_counts(one, 64)[0] == grams_by_hand(one[0], 64)).all(), one
    assert (langid.gram_counts(texts[3:], 64) == np.stack([grams_by_hand(t, 64) for t in texts[3:]])).all()


def test_fit_and_predict_brute(spark):
    """Frequencies, weights, centroids, bounds and predictions, worked out without Spark."""
    rows = [(r.doc_id, r.text, r.lang) for r in spark.read.parquet(f"{SF}/documents.parquet").orderBy("doc_id").limit(60).collect()]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(3)
    model = langid.fit(df, dims=512)
    counts = np.stack([langid.gram_counts([t], 512)[0] for _, t, _ in rows]).astype(float)
    idf = np.log((1 + len(rows)) / (1 + (counts > 0).sum(axis=0))) + 1
    assert np.allclose(model["idf"], idf) and model["languages"] == sorted({r[2] for r in rows})
    v = np.log1p(counts) * idf
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    for i, name in enumerate(model["languages"]):
        own, centre = v[[r[2] == name for r in rows]], model["centres"][model["owner"] == i]
        nearest = (own @ centre.T).argmax(axis=1)
        for j in set(nearest.tolist()):  # a centroid is the direction of what is nearest to it
            mean = own[nearest == j].sum(axis=0)
            assert centre[j] @ mean / np.linalg.norm(mean) > 0.99
        grams = counts[[r[2] == name for r in rows]].sum(axis=1)
        assert model["least"][i] == pytest.approx(0.5 * np.quantile((own @ centre.T).max(axis=1) / np.sqrt(np.minimum(grams, 64) / 64), 0.01))
    got = {r.doc_id: r for r in langid.predict(df, model).collect()}
    for (i, *_), x in zip(rows, v, strict=True):
        cos = model["centres"] @ x
        assert got[i].lang_pred == model["languages"][model["owner"][cos.argmax()]] and got[i].score == pytest.approx(cos.max())


FOREIGN = (
    "Bütün insanlar hür, haysiyet ve haklar bakımından eşit doğarlar. Akıl ve vicdana sahiptirler ve birbirlerine karşı kardeşlik zihniyeti ile hareket etmelidirler.",
    "Vse lyudi rozhdayutsya svobodnymi i ravnymi v svoyom dostoinstve i pravakh. Oni nadeleny razumom i sovestyu i dolzhny postupat v otnoshenii drug druga v dukhe bratstva.",
    "Kaikki ihmiset syntyvät vapaina ja tasavertaisina arvoltaan ja oikeuksiltaan. Heille on annettu järki ja omatunto, ja heidän on toimittava toisiaan kohtaan veljeyden hengessä.",
    "Wszyscy ludzie rodzą się wolni i równi pod względem swej godności i swych praw. Są oni obdarzeni rozumem i sumieniem i powinni postępować wobec innych w duchu braterstwa.",
    "x9 zzkx qjwv 77fe01ab9c3d kjqhz xzqv wvqk qxj zq " * 6,
)


def test_foreign_and_junk_texts_go(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang")
    model = langid.fit(langid.learned_from(docs))
    planted = spark.createDataFrame([(10**6 + i, t * n, "s") for n in (1, 20) for i, t in enumerate(FOREIGN)], "doc_id long, text string, score string")
    assert langid.keep_known(planted, model).count() == 0 and langid.keep_known(planted, model).columns == planted.columns
    held = docs.where(~(langid.fold_of("doc_id", 4) != 2))
    n, kept = held.count(), langid.keep_known(held, model).count()
    assert n > 200 and kept == n  # none of the held-out documents is rejected
    clash = langid.predict(planted, model)
    assert clash.columns == ["doc_id", "text", "lang_pred", "score", "rejected"] and {r.rejected for r in clash.collect()} == {True}


def test_quality_fit_brute_and_clashes(spark):
    rng = np.random.default_rng(8)
    d = len(quality.STATISTICS)
    x, y = rng.normal(size=(90, d)) * 3 + 1, rng.integers(0, 2, 90)
    x[y == 1] += 0.7
    rows = spark.createDataFrame([(a.tolist(), int(b), "old", 5) for a, b in zip(x, y, strict=True)], "x array<double>, label int, score string, predicted int").repartition(4)
    model = quality.fit(rows, shrink=0.2)
    centre, spread = x.mean(axis=0), x.std(axis=0)
    z, logs = (x - centre) / spread, []
    for c in (0, 1):
        own = z[y == c]
        cov = np.cov(own.T, bias=True)
        cov = 0.8 * cov + 0.2 * np.trace(cov) / d * np.eye(d)
        gap = z - own.mean(axis=0)
        logs.append(np.log(len(own) / len(z)) - 0.5 * np.linalg.slogdet(cov)[1] - 0.5 * np.einsum("ij,jk,ik->i", gap, np.linalg.inv(cov), gap))
    want = 1 / (1 + np.exp(logs[0] - logs[1]))
    assert quality.probability(model, x) == pytest.approx(want)
    got = quality.score(rows, model)
    assert got.columns == ["label", "score", "predicted"] and sorted(r.score for r in got.collect()) == pytest.approx(sorted(want))


def test_keep_good_keeps_columns(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(300).withColumnRenamed("source", "x")
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    kept = quality.keep_good(docs, labels)
    model = quality.learn(quality.with_statistics(docs.select("doc_id", "text")), labels)
    want = {r.doc_id for r in quality.score(quality.with_statistics(docs.select("doc_id", "text")), model).collect() if r.predicted}
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == want
    assert quality.keep_good(docs.limit(0), labels).count() == 0 and quality.keep_good(docs, labels.limit(0)).count() == 300


def test_languages_held_out(spark):
    rows = langid.op6_nearest_centroid_language(spark, SF).collect()
    truth = {r.doc_id: r.lang for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "lang").collect()}
    held = [r for r in rows if r.held_out]
    assert len(rows) == len(truth) and np.mean([truth[r.doc_id] == r.lang_pred for r in held]) > 0.98
    assert all(0 <= r.score <= 1 for r in rows) and sum(r.rejected for r in rows) < 0.01 * len(rows)


def test_language_odd_rows(spark):
    train = spark.createDataFrame([(i, t, l) for i, (t, l) in enumerate([("the cat sat on the mat", "en"), ("le chat est sur le tapis", "fr"), ("nothing", None), (None, "en")] * 3)], "doc_id long, text string, lang string")
    model = langid.fit(train)
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "123 !!"), (4, "the mat " * 40000), (4, "the mat"), (5, "le tapis"), (None, "日本")], "doc_id long, text string")
    got = [(r.doc_id, r.lang_pred, r.rejected) for r in langid.predict(docs, model).collect()]
    assert got[:3] == [(i, "und", True) for i in (1, 2, 3)] and [g[1] for g in got[3:6]] == ["en", "en", "fr"]
    assert got[6][2]
    none = langid.fit(train.limit(0))
    assert {r.lang_pred for r in langid.predict(docs, none).collect()} == {"und"} and langid.predict(docs.limit(0), model).count() == 0


def test_quality_held_out(spark):
    rows = {r.doc_id: r for r in quality.op5_quadratic_discriminant_quality(spark, SF).collect()}
    marks = [r for r in spark.read.parquet(f"{SF}/labels.parquet").collect() if rows[r.doc_id].held_out]
    assert np.mean([rows[r.doc_id].predicted == r.quality for r in marks]) > 0.97
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in rows.values())


def test_density_difference_by_formula():
    rng = np.random.default_rng(1)
    d = len(quality.STATISTICS)
    cov = np.cov(rng.normal(size=(d, 100)))
    means = rng.normal(size=(2, d))
    parts = [{"mean": m, "inverse_root": np.linalg.inv(np.linalg.cholesky(cov)), "log": float(np.log(p) - np.log(np.diag(np.linalg.cholesky(cov))).sum())} for m, p in zip(means, (0.3, 0.7), strict=True)]
    x = rng.normal(size=(5, d))
    dens = [np.log(p) - 0.5 * np.linalg.slogdet(cov)[1] - 0.5 * np.einsum("ij,jk,ik->i", x - m, np.linalg.inv(cov), x - m) for m, p in zip(means, (0.3, 0.7), strict=True)]
    got = quality.probability({"centre": np.zeros(d), "spread": np.ones(d), "classes": parts}, x)
    assert got == pytest.approx(1 / (1 + np.exp(dens[0] - dens[1])))


def test_quality_odd_rows(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "x " * 60000), (3, "x"), (None, "y")], "doc_id long, text string")
    stats = quality.with_statistics(docs)
    labels = spark.createDataFrame([(1, None), (2, 5), (3, 1)], "doc_id long, quality int")
    assert {(r.score, r.predicted) for r in quality.score(stats, quality.learn(stats, labels)).collect()} == {(0.5, 1)}
    assert quality.score(stats.limit(0), None).count() == 0


def test_fitting_sample_keeps_its_rule_on_many_rows(spark):
    """More rows than fit_rows in one hash bucket: long texts, three in ten, must still be met."""
    long = "every morning they walk along quiet rivers before work begins"
    train = spark.range(200000).selectExpr("id as doc_id", f"if(id % 10 < 7, 'ab', '{long}') as text", "'en' as lang")
    docs = spark.createDataFrame([(1, long)], "doc_id long, text string")
    models = [langid.fit(train.repartition(n), fit_rows=20, centroids=2) for n in (1, 6)]
    assert all(langid.predict(docs, m).first().score > 0.99 for m in models)
    assert np.allclose(models[0]["centres"], models[1]["centres"])
