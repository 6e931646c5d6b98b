"""Language, toxicity, licenses and audio: held-out accuracy, exact round trips, and the awkward cases."""

import hashlib
import io
import random
import time
import wave
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from veridup.llm import language, licenses, telephony, toxicity
from veridup.llm.sampling import held_out, stratified

SF = "/root/testdata/sf0.01"


def fold(doc_id):
    return zlib.crc32(str("" if doc_id is None else doc_id).encode()) % 3 == 1


def test_folds_and_samples(spark):
    df = spark.createDataFrame([(k, "a" if k % 10 else "b") for k in range(3000)] + [(None, "a")], "doc_id long, lang string")
    assert all(r["h"] == fold(r["doc_id"]) for r in df.select("doc_id", held_out(F.col("doc_id")).alias("h")).collect())
    n = {r["lang"]: r["count"] for r in stratified(df, "lang", ["doc_id"], 200).groupBy("lang").count().collect()}
    assert n == {"a": 200, "b": 200}


def test_samples_of_null_and_repeated_ids(spark):
    """Null ids, three ids and copies of one row: bounded, never empty, a row once."""
    df = spark.range(20_000).select(F.lit(None).cast("long").alias("doc_id"), F.col("id").cast("string").alias("text"), F.lit("a").alias("lang"))
    three = spark.range(20_000).select((F.col("id") % 3).alias("doc_id"), F.col("id").cast("string").alias("text"), F.lit("b").alias("lang"))
    same = spark.range(20_000).select(F.lit(5).cast("long").alias("doc_id"), F.lit("x").alias("text"), F.lit("c").alias("lang"))
    few = spark.range(20_000).select((F.col("id") % 3).alias("doc_id"), F.lit("y").alias("text"), F.lit("d").alias("lang"))
    n = {r["lang"]: r["count"] for r in stratified(df.unionAll(three).unionAll(same).unionAll(few), "lang", ["doc_id", "text"], 1000).groupBy("lang").count().collect()}
    assert n == {"a": 1000, "b": 1000, "c": 1, "d": 3}
    with pytest.raises(ValueError):
        stratified(spark.range(300).selectExpr("id", "cast(id as string) AS lang"), "lang", ["id"], 2)


def test_language_held_out(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = language.op8_string_kernel_language(spark, SF).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert len(out) > 200 and np.mean([r["lang"] == r["lang_pred"] for r in out]) > 0.98
    assert all(0 <= r["score"] <= 1 for r in out)


def test_language_awkward(spark, docs, clashing, empty, awkward):
    model = language.fit_language(docs)
    for frame in (docs, clashing):
        rows = language.predict_language(frame, model).collect()
        assert len(rows) == len(awkward)
        assert all((r["lang_pred"], r["score"]) == ("und", 0.0) for r in rows if r["doc_id"] in (50, 51))
        assert {r["lang_pred"] for r in rows} == {"und", "xx"}
    assert language.fit_language(empty) is None and language.predict_language(empty, None).count() == 0
    assert {r["lang_pred"] for r in language.predict_language(docs, None).collect()} == {"und"}


def test_prediction_uses_text_alone(spark, docs):
    model = language.fit_language(docs)
    moved = docs.withColumns({"doc_id": F.col("doc_id") + 7, "lang": F.lit("zz"), "source": F.lit(None)})
    a, b = (sorted((str(r["lang_pred"]), r["score"]) for r in language.predict_language(d, model).collect()) for d in (docs, moved))
    assert a == b


def plain_grams(text):
    """The blended spectrum as sets of strings."""
    signs = "".join(low if c.isalpha() and len(low := c.lower()) == 1 else c if c.isalpha() else " " for c in text)
    signs = " " + " ".join(signs.split(" ")).strip() + " "
    while "  " in signs:
        signs = signs.replace("  ", " ")
    return {(n, signs[k : k + n]) for n in range(1, 5) for k in range(len(signs) - n + 1)}


def test_grams_are_exact(awkward):
    texts = [t for _, t in awkward if t and any(c.isalpha() for c in t)] + ["x", "Straße ÀÉ İx 日本 a😀b", "a" * 3 + "\n" * 4 + "b"]
    every = [language.grams_of(t) for t in texts]
    assert [g.total for g in every] == [len(plain_grams(t)) for t in texts]
    marks = language.Landmarks(every[:20])
    assert len(marks.vocabulary) == len(set().union(*map(plain_grams, texts[:20])))
    for t, g in list(zip(texts, every))[-12:]:
        a = plain_grams(t)
        want = [len(a & (b := plain_grams(u))) / np.sqrt(len(a) * len(b)) for u in texts[:20]]
        assert np.allclose(marks.kernel(g), want, rtol=1e-12)


def test_language_against_plain_ridge():
    """Predictions equal those of kernel ridge regression written out with sets of strings."""
    pick = random.Random(2)
    base = {"d": "der hund lief durch den wald und sah einen alten baum dort".split(), "e": "the dog ran through the wood and saw an old tree there".split(), "f": "le chien court dans la foret et voit un vieil arbre ici".split()}
    texts = [(k, " ".join(pick.choices(words, k=12))) for k, words in base.items() for _ in range(9)]
    labels = np.array([k for k, _ in texts], object)
    every = [language.grams_of(t) for _, t in texts]
    marked = [k for k in range(27) if k % 9 < 4]
    marks = language.Landmarks([every[k] for k in marked])
    model = language.KernelRidge(marks, np.stack([marks.kernel(every[k]) for k in marked]), np.stack([marks.kernel(g) for g in every]), labels)

    sets = [plain_grams(t) for _, t in texts]

    def kernel(a, b):
        return len(a & b) / np.sqrt(len(a) * len(b))

    own = np.array([[kernel(sets[a], sets[b]) for b in marked] for a in marked])
    values, vectors = np.linalg.eigh(own)
    root = vectors[:, values > 1e-8 * values.max()] / np.sqrt(values[values > 1e-8 * values.max()])
    mapped = np.column_stack([np.array([[kernel(a, sets[b]) for b in marked] for a in sets]) @ root, np.ones(27)])
    targets = np.array([[1.0 if k == c else -1.0 for c in "def"] for k in labels])
    gram = mapped.T @ mapped / 27
    penalty = language.RIDGE * np.trace(gram) / len(gram) * np.eye(len(gram))
    penalty[-1, -1] = 1e-9
    solved = np.linalg.solve(gram + penalty, mapped.T @ targets / 27)
    new = ["the tree saw a dog", "der baum sah den hund", "le chien voit", "xyz qqq", "Ein alter Hund!"]
    want = np.array([np.append(np.array([kernel(plain_grams(t), sets[b]) for b in marked]) @ root, 1.0) @ solved for t in new])
    found, some = model.scores([*new, None, "123"])
    assert np.allclose(found[:5], want, atol=1e-5) and some.tolist() == [True] * 5 + [False] * 2
    names, scores = language.language_of(model, [*new, None])
    assert names == [*("def"[k] for k in want.argmax(1)), "und"] and np.allclose(scores[:5], np.clip((want.max(1) + 1) / 2, 0, 1), atol=1e-5)


def test_toxicity_held_out(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit_toxicity(docs, labels)
    out = toxicity.score_toxicity(docs, model).join(labels.select("doc_id", F.col("toxic").alias("y")), "doc_id").collect()
    unseen = [r for r in out if fold(r["doc_id"])]
    caught = np.mean([r["toxic"] for r in unseen if r["y"] == 1])
    wrong = np.mean([r["toxic"] for r in unseen if r["y"] == 0])
    assert caught > 0.8 and wrong < 0.01
    assert sorted(model.thresholds) == model.thresholds
    assert all(0 <= r["expected_severity"] <= 3 and r["kept"] is not r["toxic"] for r in out)


def test_cumulative_link_recovers_order():
    draw = np.random.default_rng(3)
    w, t = np.array([2.0, -1.0, 0.0, 3.0]), np.array([0.5, 2.0, 4.0])
    x = draw.random((4000, 4)) < 0.5
    z = x @ w + draw.logistic(size=4000)
    grades = (z[:, None] > t[None, :]).sum(1)
    rows = [np.flatnonzero(r) for r in x]
    found, thresholds = toxicity.fit_cumulative(rows, grades, 4, ridge=0.01, rounds=2000, signed=True)
    assert np.allclose(found, w, atol=0.3) and np.allclose(thresholds, t, atol=0.3)
    held, _ = toxicity.fit_cumulative(rows, grades, 4, ridge=0.01, rounds=2000)
    assert held.min() == 0 and np.allclose(held[[0, 3]], w[[0, 3]], atol=0.5)


def test_severity_by_definition():
    """The fit is where the penalised likelihood, written out row by row, has its least; scores are the link's sums."""
    draw = np.random.default_rng(5)
    x = draw.random((300, 3)) < 0.4
    grades = np.clip((x @ np.array([2.0, 1.0, 3.0]) + draw.logistic(size=300)).astype(int), 0, 3)
    w, t = toxicity.fit_cumulative([np.flatnonzero(r) for r in x], grades, 3, rounds=5000)

    def loss(w, t):
        total = toxicity.RIDGE / 2 * float(w @ w)
        for row, g in zip(x, grades):
            above = [1.0, *(1 / (1 + np.exp(-(float(row @ w) - k))) for k in t), 0.0]
            total -= np.log(above[g] - above[g + 1])
        return total

    least = loss(w, t)
    for k in range(3):
        for step in (-0.02, 0.02):
            moved = w.copy()
            moved[k] = max(0.0, moved[k] + step)
            assert loss(moved, t) >= least - 1e-4
            moved = t.copy()
            moved[k] += step
            assert loss(w, moved) >= least - 1e-4
    model = toxicity.CumulativeLink({"bad": 2.0, "wors-": 1.0}, [0.5, 1.5, 3.0])
    ((severity, p, grade),) = toxicity.severities(model, ["Bad, worse!"])
    above = [1 / (1 + np.exp(-(3.0 - k))) for k in (0.5, 1.5, 3.0)]
    assert np.isclose(severity, sum(above)) and np.isclose(p, above[0]) and grade == int(np.argmax(-np.diff([1.0, *above, 0.0])))


def test_given_grades_are_learned(spark):
    """Grades of the labels decide: the same words with other grades give another severity."""
    texts = [(k, "alpha words here" if k % 3 == 0 else "beta words here" if k % 3 == 1 else "plain words here") for k in range(900)]
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    severe = {}
    for a, b in ((1, 3), (3, 1)):
        labels = spark.createDataFrame([(k, int(k % 3 < 2), {0: a, 1: b, 2: 0}[k % 3]) for k, _ in texts], "doc_id long, toxic int, grade int")
        model = toxicity.fit_toxicity(docs, labels)
        severe[a] = [x[0] for x in toxicity.severities(model, ["alpha", "beta", "plain"])]
    assert severe[1][0] < severe[1][1] and severe[3][0] > severe[3][1] and max(severe[1][2], severe[3][2]) < 0.5


def test_weights_only_add(spark):
    docs, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    assert min(toxicity.fit_toxicity(docs, labels).weights.values()) > 0


def test_toxicity_awkward(spark, docs, clashing, empty, awkward):
    labels = spark.createDataFrame([(None, 1, 0), (10, 1, None), (11, 0, 1), (12, 0, 0), (12, 0, 1), (999, 1, 1)], "doc_id long, quality int, toxic int")
    model = toxicity.fit_toxicity(docs, labels)
    for frame in (docs, clashing):
        assert toxicity.score_toxicity(frame, model).count() == len(awkward)
    assert toxicity.fit_toxicity(docs, labels.where("false")) is None
    assert not any(r["toxic"] for r in toxicity.score_toxicity(docs, None).collect())
    assert toxicity.score_toxicity(empty, None).count() == 0


def test_templates_find_themselves():
    scanner = licenses.LicenseScanner(licenses.TEMPLATES)
    for name, text in licenses.TEMPLATES.items():
        (found,) = scanner.scan(text.upper())
        assert found[0] == name and found[3] == 0
        assert scanner.reductions(" ".join(licenses.words_of(text)))[0][1].split("-")[0] == name.split("-")[0]


def test_wording(spark, docs, clashing, empty):
    rows = [
        (1, "Text before.\nLicensed under the Apache License, Version 2.0.\nAll rights reserved.\nmore"),
        (2, "prose and Released under the MIT Licence. and prose"),
        (3, "they licensed the song to a friend, all rights were reserved for later"),
        (4, "\n".join(licenses.TEMPLATES["MIT-text"].replace(". ", ".\n").split("\n"))),
        (5, "This work is licensed under the GNU General Public License, version 2."),
        (6, None),
    ]
    found = licenses.scan_licenses(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r["doc_id"], r["license"], r["differences"], r["exact"]) for r in found) == [(1, "Apache-2.0", 0, True), (1, "all-rights-reserved", 0, True), (2, "MIT", 1, False), (4, "MIT-text", 0, True), (5, "GPL-2.0", 0, True)]
    assert [r["line"] for r in found if r["doc_id"] == 1] == [1, 1]
    assert [(r["missing"], r["added"]) for r in found if r["doc_id"] == 2] == [("license", "")]
    assert licenses.scan_licenses(empty).count() == licenses.scan_licenses(docs).count() == licenses.scan_licenses(clashing).count() == 0


def test_short_notice_below_similar_wording():
    """A notice is found word for word though many longer templates save more bytes on what stands before it."""
    wording = "Permission to use, copy, modify and share this work in source and binary forms, for any purpose and without charge, is granted provided that the above copyright notice and this list of conditions are kept in all copies of the software or documentation.\nThe authors give no warranty of any kind, express or implied, and shall not be liable for any claim or damages arising from the use of the software.\n"
    scanner = licenses.LicenseScanner(licenses.TEMPLATES)
    for name in ("CC-BY-4.0", "MIT", "all-rights-reserved"):
        block = wording + licenses.TEMPLATES[name]
        assert name not in [n for _, n in scanner.reductions(" ".join(licenses.words_of(block)))[:4]]
        assert [(x[0], x[3]) for x in scanner.scan(block)] == [(name, 0)]


def test_long_blocks_in_windows():
    """Thousands of notices in one block: all found, where they are, in time that grows with their number."""
    pick, names = random.Random(4), sorted(licenses.TEMPLATES)
    took = []
    for many in (200, 2000):
        chosen = [pick.choice(names) for _ in range(many)]
        texts = [licenses.TEMPLATES[n] + " " + " ".join(f"filler{pick.randrange(10**6)}" for _ in range(pick.randint(3, 9))) for n in chosen]
        ends = np.cumsum([len(licenses.words_of(t)) for t in texts])
        began = time.perf_counter()
        found = licenses.LicenseScanner(licenses.TEMPLATES).scan("\n".join(texts))
        took.append(time.perf_counter() - began)
        want = sorted(zip([0, *ends[:-1].tolist()], chosen))
        exact = sorted((x[-1], x[0]) for x in found if x[3] == 0)
        assert len(exact) == many and [a for a, _ in exact] == [a for a, _ in want]
        assert sum(a != b for (_, a), (_, b) in zip(exact, want)) == 0
    assert took[1] < 20 * took[0] + 2


@pytest.mark.parametrize("seed", [1, 2])
def test_changed_wording_against_counting(spark, seed):
    """Words dropped from, added to or changed in notices are counted as they were made."""
    pick = random.Random(seed)
    for name in ("MIT-text", "BSD-2-text", "ISC-text"):
        if name not in licenses.TEMPLATES:
            continue
        words = licenses.words_of(licenses.TEMPLATES[name])
        gone, new, other = (sorted(pick.sample(range(5, len(words) - 5), 3)) for _ in range(3))
        dropped = [w for k, w in enumerate(words) if k not in gone]
        added = [x for k, w in enumerate(words) for x in ([f"extra{k}", w] if k in new else [w])]
        changed = [f"other{k}" if k in other else w for k, w in enumerate(words)]
        for made, missing, more in ((dropped, [words[k] for k in gone], []), (added, [], [f"extra{k}" for k in new]), (changed, [words[k] for k in other], [f"other{k}" for k in other])):
            (x,) = [x for x in licenses.LicenseScanner(licenses.TEMPLATES).scan("before this " + " ".join(made) + " and after") if x[0] == name]
            assert x[3] == 3 and sorted(x[4].split()) == sorted(missing) and sorted(x[5].split()) == sorted(more)


def test_licenses_against_lines(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()
    notices = {v: k for k, v in licenses.TEMPLATES.items()}
    expected = sorted((r["doc_id"], notices[x]) for r in docs for x in r["text"].split("\n") if x in notices)
    assert sorted((r["doc_id"], r["license"]) for r in licenses.op3_license_compression(spark, SF).collect()) == expected


def plain_mulaw(code):
    code = ~code & 0xFF
    size = (((code & 15) << 3) + 132 << (code >> 4 & 7)) - 132
    return -size if code & 128 else size


def plain_alaw(code):
    code ^= 0x55
    size, exponent = (code & 15) << 4, code >> 4 & 7
    size = size + 8 if exponent == 0 else size + 264 << exponent - 1
    return size if code & 128 else -size


def plain_adpcm(data, block):
    out = []
    for at in range(0, len(data), block):
        value, place = int.from_bytes(data[at : at + 2], "little", signed=True), min(88, data[at + 2])
        out.append(value)
        for byte in data[at + 4 : at + block]:
            for code in (byte & 15, byte >> 4):
                step = int(telephony.STEPS[place])
                change = (step >> 3) + (step if code & 4 else 0) + (step >> 1 if code & 2 else 0) + (step >> 2 if code & 1 else 0)
                value = max(-32768, min(32767, value - change if code & 8 else value + change))
                place = max(0, min(88, place + int(telephony.MOVES[code & 7])))
                out.append(value)
    return out


def crc_of(samples):
    return zlib.crc32(b"".join(x.to_bytes(2, "little", signed=True) for x in samples))


def plain_digests(text):
    """All values of a text's medium, sample by sample."""
    b = (text or "").encode()
    p = b + b" " * (-len(b) % 192 or (0 if b else 192))
    head = b"RIFF" + (4 + 8 + 18 + 8 + 4 + 8 + len(p) + len(p) % 2).to_bytes(4, "little") + b"WAVEfmt " + (18).to_bytes(4, "little")
    head += b"".join(x.to_bytes(n, "little") for x, n in ((7, 2), (1, 2), (8000, 4), (8000, 4), (1, 2), (8, 2), (0, 2)))
    medium = head + b"fact" + (4).to_bytes(4, "little") + len(p).to_bytes(4, "little") + b"data" + len(p).to_bytes(4, "little") + p
    x = [plain_mulaw(c) for c in p]
    twice = []
    for k, v in enumerate(x):
        around = [x[min(max(j, 0), len(x) - 1)] for j in range(k - 3, k + 5)]
        twice += [v, max(-32768, min(32767, sum(int(w) * s for w, s in zip(telephony.HALFWAY, around)) + 2048 >> 12))]
    changes = sum((a < 0) != (c < 0) for a, c in zip(x, x[1:]))
    feature = f"n={len(x)} energy={sum(v * v for v in x)} sum={sum(x)} changes={changes} peak={max(map(abs, x))} pcm_crc32={crc_of(twice)}"
    return len(b), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-16:]), len(medium), hashlib.sha256(medium).hexdigest(), feature, crc_of([plain_alaw(c) for c in p]), crc_of(plain_adpcm(p, 192))


def test_media_digests(spark, docs, clashing, empty, awkward, sf_of):
    """Every value against one computed sample by sample; the awkward texts but the longest, whose bytes alone are compared."""
    short = [(i, t) for i, t in awkward if len(t or "") < 5000]
    for frame in (docs, clashing):
        rows = [tuple(r) for r in telephony.media_digests(telephony.store_texts(frame)).collect()]
        assert len(rows) == len(awkward)
        found = sorted((r for r in rows if r[1] < 5000), key=str)
        assert found == sorted(((i, *plain_digests(t)) for i, t in short), key=str)
        (long,) = [r for r in rows if r[1] >= 5000]
        b = next(t for _, t in awkward if len(t or "") >= 5000).encode()
        assert long[1:5] == (len(b), len(p := b + b" " * (-len(b) % 192)), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-16:]))
    assert telephony.media_digests(telephony.store_texts(empty)).count() == 0
    folder = sf_of(documents=docs)
    assert sorted(map(str, telephony.op7_telephony_audio(spark, folder).collect())) == sorted(map(str, telephony.media_digests(telephony.store_texts(docs)).collect()))


@pytest.mark.parametrize("coding", ["mulaw", "alaw", "adpcm"])
def test_store_and_decode(docs, awkward, coding):
    media = telephony.store_texts(docs, coding)
    out = telephony.decode_media(media).collect()
    assert sorted(bytes(r["payload"]) for r in out) == sorted(telephony.payload_of((t or "").encode()) for _, t in awkward)
    expand = {"mulaw": lambda p: [plain_mulaw(c) for c in p], "alaw": lambda p: [plain_alaw(c) for c in p], "adpcm": lambda p: plain_adpcm(p, 192)}[coding]
    for r in sorted(out, key=lambda r: len(r["payload"]))[:3]:
        with wave.open(io.BytesIO(bytes(r["pcm"]))) as w:
            samples = expand(bytes(r["payload"]))
            assert (w.getframerate(), w.getnframes(), w.getsampwidth()) == (16000, 2 * len(samples), 2)
            assert np.frombuffer(w.readframes(10**6), "<i2")[::2].tolist() == samples
    assert telephony.decode_media(docs.sparkSession.createDataFrame([(1, None)], "doc_id long, medium binary")).first()["pcm"] is None


@pytest.mark.parametrize("kind", [telephony.MULAW, telephony.ALAW])
def test_companding(kind):
    table = telephony.TABLES[kind]
    assert len(set(table.tolist())) in (255, 256) and abs(int(table.max())) > 32_000
    codes = np.arange(256, dtype=np.uint8)
    assert (table[telephony.compand(table, kind)] == table).all()
    wav = telephony.wave(codes.tobytes(), kind)
    assert telephony.parse_wave(wav)[3] == codes.tobytes()


def test_adpcm():
    """Decoding across blocks equals decoding sample by sample."""
    pick, block = random.Random(1), 64
    data = b"".join(bytes([pick.randrange(256), pick.randrange(256), pick.randrange(89), 0]) + bytes(pick.randrange(256) for _ in range(block - 4)) for _ in range(7))
    assert telephony.adpcm_decode(data, block).tolist() == plain_adpcm(data, block)
    tone = (np.sin(np.arange(121 * 5) / 9) * 9000).astype(np.int16)
    assert np.abs(telephony.adpcm_decode(telephony.adpcm_encode(tone, block), block).astype(int) - tone).mean() < 200
    kind, rate, size, back = telephony.parse_wave(telephony.wave(data, telephony.IMA_ADPCM, 8000, block))
    assert (kind, rate, size, back) == (17, 8000, block, data)


def test_resampling_keeps_a_tone():
    tone = (np.sin(np.arange(4000) * 2 * np.pi * 400 / 8000) * 10_000).astype(np.int16)
    twice = telephony.resample(tone, 8000, 16000)
    want = np.sin(np.arange(8000) * 2 * np.pi * 400 / 16000) * 10_000
    assert np.abs(twice[50:-50] - want[50:-50]).max() < 60
    assert len(telephony.resample(tone, 8000, 11025)) == (3999 * 11025) // 8000 + 1
