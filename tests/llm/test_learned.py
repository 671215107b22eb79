"""The three learned operators: held-out accuracy, folds, and awkward rows."""

import zlib

import numpy as np
import pytest

from idlink.llm import language_models, quality_rules, toxicity_network

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def tables(spark):
    return {t: spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels")}


def accuracy(rows, truth):
    pairs = [(r["predicted"], truth[r["doc_id"]]) for r in rows if r["held_out"] and r["doc_id"] in truth]
    return np.mean([a == b for a, b in pairs])


def test_quality_on_held_out_rows(tables):
    truth = {r["doc_id"]: r["quality"] for r in tables["labels"].collect()}
    rows = quality_rules.scored(tables["documents"], tables["labels"]).collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in rows)
    assert accuracy(rows, truth) > 0.95 and all(0 <= r["score"] <= 1 for r in rows)


def test_quality_ignores_held_out_labels(tables):
    from pyspark.sql import functions as F

    turned = tables["labels"].withColumn("quality", F.when(F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(3)) == 1, 1 - F.col("quality")).otherwise(F.col("quality")))
    assert quality_rules.learned(tables["documents"], turned) == quality_rules.learned(tables["documents"], tables["labels"])


def test_quality_odd_rows(odd_docs, no_docs, tables, spark):
    rows = quality_rules.scored(odd_docs, tables["labels"]).collect()
    assert len(rows) == odd_docs.count() and all(r["score"] is not None for r in rows)
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert {r["score"] for r in quality_rules.scored(odd_docs, none).collect()} == {0.5}
    assert quality_rules.scored(no_docs, tables["labels"]).collect() == []
    kept = quality_rules.accepted(odd_docs, quality_rules.learned(odd_docs, none))
    assert kept.columns == odd_docs.columns and kept.count() == odd_docs.count()


def test_toxicity_on_held_out_rows(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    truth = {r["doc_id"]: r["toxic"] for r in labels.collect()}
    rows = toxicity_network.scored(docs, labels, 3000).collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in rows[:500])
    assert accuracy(rows, truth) > 0.96
    caught = [r["predicted"] for r in rows if r["held_out"] and truth.get(r["doc_id"]) == 1]
    assert np.mean(caught) > 0.85


def test_toxicity_windows_cover_all_words():
    sizes = np.array([0, 1, 32, 33, 48, 49, 200])
    text, first, size = toxicity_network.windows(sizes)
    starts = np.cumsum(sizes) - sizes
    for k, n in enumerate(sizes.tolist()):
        seen = {w for t, f, s in zip(text, first, size) if t == k for w in range(f - starts[k], f - starts[k] + s)}
        assert seen == set(range(n))


def test_toxicity_gradients():
    net = toxicity_network.Network(np.arange(5, dtype=np.uint64), np.linspace(-1, 1, 5))
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    rng = np.random.default_rng(0)
    inputs = rng.standard_normal((7, toxicity_network.INPUT))
    words, size, y = rng.integers(0, 7, (4, toxicity_network.WINDOW)), np.array([32, 5, 1, 20]), np.array([1.0, 0, 1, 0])

    def loss():
        p = 1 / (1 + np.exp(-net.run(*net.projected(inputs), words, size)))
        return -(y * np.log(p) + (1 - y) * np.log(1 - p)).mean()

    g, d_inputs = net.gradients(inputs, words, size, y)
    for value, slope in [(inputs, d_inputs), *((net.p[k], g[k]) for k in g)]:
        at = tuple(rng.integers(0, s) for s in value.shape)
        held = value[at]
        value[at] = held + 1e-3
        up = loss()
        value[at] = held - 1e-3
        down = loss()
        value[at] = held
        assert slope[at] == pytest.approx((up - down) / 2e-3, rel=1e-2, abs=1e-5)


def test_toxicity_odd_rows(odd_docs, no_docs, tables, spark):
    rows = toxicity_network.scored(odd_docs, tables["labels"]).collect()
    assert len(rows) == odd_docs.count() and all(0 <= r["score"] <= 1 for r in rows)
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert {r["score"] for r in toxicity_network.scored(odd_docs, none).collect()} == {0.5}
    assert toxicity_network.scored(no_docs, none).collect() == []


def test_language_on_held_out_rows(tables):
    truth = {r["doc_id"]: r["lang"] for r in tables["documents"].collect()}
    rows = language_models.identified(tables["documents"]).collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in rows)
    assert np.mean([r["lang_pred"] == truth[r["doc_id"]] for r in rows if r["held_out"]]) > 0.98


def test_language_models_are_distributions():
    words = ["ana", "anna", "nana", "banana", "ban", "a"]
    code, _ = language_models.grams(words)
    codes, n = language_models._summed(code, np.ones(len(code)))
    models = language_models.Models(["x"], {"x": (codes, n)})
    alphabet = np.arange(language_models.SYMBOLS + 2)
    for word in ("b", "an", "zz"):
        context = language_models.grams([word])[0][-2] if len(word) > 1 else language_models.grams([word])[0][0]
        after = ((int(context) << language_models.WIDTH) & ((1 << 60) - 1)) | alphabet
        assert np.exp(models.of(after)[:, 0].astype(float)).sum() == pytest.approx(1, abs=0.01)


def test_language_models_keep_every_gram(odd_docs, spark, monkeypatch):
    """Models kept as tables give what models sent to the tasks give, from the counts of all grams."""
    sent = language_models.learned(odd_docs, most_sent=1 << 40)
    kept = language_models.learned(odd_docs, most_sent=0)
    assert isinstance(sent, language_models.Models) and isinstance(kept, language_models.Tables)
    codes = [np.unique(np.concatenate([m.codes[k] for m in sent.each])) for k in range(language_models.ORDER)]
    assert [len(c) for c in codes] == [s.count() for s in kept.seen]
    rare = {r["code"]: r["p"] for r in kept.of(spark.createDataFrame([(int(c),) for c in codes[-1]], "code long")).collect()}
    expected = dict(zip(codes[-1].tolist(), np.exp(sent.of(codes[-1]).astype(float)), strict=True))
    assert all(rare[c] == pytest.approx(expected[c], rel=1e-4) for c in expected)
    key = lambda r: (str(r["doc_id"]), r["entropy"] or 0)
    a, b = (sorted(language_models.entropies(odd_docs, m).collect(), key=key) for m in (sent, kept))
    assert len(a) == len(b) == odd_docs.count()
    for x, y in zip(a, b, strict=True):
        assert (x["doc_id"], x["letters"], x["lang_pred"]) == (y["doc_id"], y["letters"], y["lang_pred"])
        assert x["score"] == pytest.approx(y["score"], abs=1e-4) and (x["entropy"] or 0) == pytest.approx(y["entropy"] or 0, rel=1e-4)
    monkeypatch.setattr(language_models, "MOST_SENT", 0)
    assert language_models.identified(odd_docs).count() == odd_docs.count()


def test_language_odd_rows(odd_docs, no_docs):
    rows = language_models.identified(odd_docs).collect()
    assert len(rows) == odd_docs.count()
    for r, d in zip(sorted(rows, key=lambda r: str(r["doc_id"])), sorted(odd_docs.collect(), key=lambda r: str(r["doc_id"]))):
        assert r["lang_pred"] in ("en", "de", "und")
    letters = {d["doc_id"]: any(c.isalpha() for c in d["text"] or "") for d in odd_docs.collect() if d["doc_id"] is not None}
    seen = {}
    for r in rows:
        if r["doc_id"] is not None:
            seen[r["doc_id"]] = seen.get(r["doc_id"], False) or r["lang_pred"] != "und"
    assert {i for i, s in seen.items() if not s} == {i for i, has in letters.items() if not has}
    assert language_models.identified(no_docs).collect() == []
    assert {r["lang_pred"] for r in language_models.identified(odd_docs.drop("lang").selectExpr("*", "cast(null as string) lang")).collect()} == {"und"}


def test_letters_never_share_a_spelling():
    letters = [chr(c) for c in (*range(0x61, 0x17F), *range(0x4E00, 0x9FFF, 7), *range(0xAC00, 0xD7A3, 11), 0x20000, 0x2FA1D, 0x7FF, 0x800) if chr(c).isalpha()]
    code, word = language_models.grams(letters)
    spelt = {}
    for c, w in zip(code.tolist(), word.tolist()):
        spelt.setdefault(w, []).append(c)
    assert len({tuple(v) for v in spelt.values()}) == len(letters)
    one, of = language_models.grams(["a丞b", "xy"])
    assert len(one[of == 0]) == 5 and len(one[of == 1]) == 3


def test_language_probabilities_equal_a_plain_reference():
    """Interpolated Kneser-Ney over dictionaries of symbol tuples, every order, against the sorted arrays."""
    words = ["ana", "anna", "nana", "banana", "ban", "a", "na", "丞相", "丞丞"]
    times = [3, 1, 2, 5, 1, 7, 1, 2, 1]

    def symbols(word):
        out = []
        for c in map(ord, word):
            out += [c + 2] if c < 2048 else [c // 2048 + 2050, c % 2048 + 2]
        return (0, 0, 0, 0, 1, *out, 1)

    counts = {}
    for word, n in zip(words, times):
        s = symbols(word)
        for i in range(5, len(s)):
            key = s[i - 4 : i + 1]
            counts[key] = counts.get(key, 0) + n
    levels = {5: counts}
    for order in (4, 3, 2, 1):
        lower = {}
        for key in levels[order + 1]:
            lower[key[1:]] = lower.get(key[1:], 0) + 1
        levels[order] = lower

    def p(gram):
        if not gram:
            return 1 / (language_models.SYMBOLS + 2)
        level = levels[len(gram)]
        once, twice = (sum(v == k for v in level.values()) for k in (1, 2))
        d = min(0.95, max(0.1, once / (once + 2 * twice))) if once else 0.5
        same = [v for k, v in level.items() if k[:-1] == gram[:-1]]
        if not same:
            return p(gram[1:])
        return max(level.get(gram, 0) - d, 0) / sum(same) + d * len(same) / sum(same) * p(gram[1:])

    code, word = language_models.grams(words)
    codes, n = language_models._summed(code, np.asarray(times, float)[word])
    models = language_models.Models(["x"], {"x": (codes, n)})
    for text in (*words, "band", "zan", "相", "anb"):
        s, got = symbols(text), models.of(language_models.grams([text])[0])[:, 0]
        assert [p(s[i - 4 : i + 1]) for i in range(5, len(s))] == pytest.approx(np.exp(got.astype(float)).tolist(), rel=1e-4)


def test_toxicity_learns_from_long_texts(spark):
    """A long text gives segments from all of it, however long it is; nothing is dropped for its size."""
    words = [f"w{chr(97 + i % 26)}{chr(97 + i // 26 % 26)}{chr(97 + i // 676)}" for i in range(9000)]
    parts = toxicity_network.segments(" ".join(words), "7")
    assert len(parts) == toxicity_network.SEGMENTS and parts == toxicity_network.segments(" ".join(words), "7")
    at = {w: i for i, w in enumerate(words)}
    starts = [at[p[0]] for p in parts]
    assert starts == sorted(starts) and starts[-1] > 4500 and all(words[s : s + len(p)] == p for s, p in zip(starts, parts))
    assert [w for p in toxicity_network.segments("a b c", "") for w in p] == ["a", "b", "c"] and toxicity_network.segments(None) == [[]]
    toxic, clean = "vile filth spew rotten scum", "calm river stone meadow light"
    rows = [(i, " ".join([toxic if i % 2 else clean] * (9000 if i % 10 < 2 else 20))) for i in range(120)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, 0, i % 2) for i, _ in rows], "doc_id long, quality int, toxic int")
    found = {r["doc_id"]: r["predicted"] for r in toxicity_network.scored(docs, labels).collect()}
    assert all(found[i] == i % 2 for i, _ in rows)


def test_toxicity_forward_pass_equals_a_scalar_loop():
    """One window at a time, a word at a time, in plain Python."""
    import math

    net = toxicity_network.Network(np.arange(5, dtype=np.uint64), np.linspace(-1, 1, 5))
    rng = np.random.default_rng(3)
    inputs = rng.standard_normal((9, toxicity_network.INPUT)).astype(np.float32)
    words, size = rng.integers(0, 9, (3, toxicity_network.WINDOW)), np.array([32, 3, 1])
    got = net.run(*net.projected(inputs), words, size)
    k, sig = toxicity_network.HIDDEN, lambda v: 1 / (1 + math.exp(-v))
    times = lambda v, m: [sum(a * float(m[i, j]) for i, a in enumerate(v)) for j in range(m.shape[1])]
    for row, n, logit in zip(words, size, got):
        states = [[0.0] * (2 * k) for _ in range(n)]
        for side, order in (("f", range(n)), ("b", range(n - 1, -1, -1))):
            h = [0.0] * k
            for t in order:
                x = [a + float(c) for a, c in zip(times(inputs[row[t]].tolist(), net.p[f"{side}_x"]), net.p[f"{side}_c"])]
                u = times(h, net.p[f"{side}_h"])
                z, r = [sig(x[j] + u[j]) for j in range(k)], [sig(x[k + j] + u[k + j]) for j in range(k)]
                new = [math.tanh(x[2 * k + j] + r[j] * u[2 * k + j]) for j in range(k)]
                h = [(1 - z[j]) * new[j] + z[j] * h[j] for j in range(k)]
                states[t][: k] = h if side == "f" else states[t][:k]
                if side == "b":
                    states[t][k:] = h
        energy = [sum(math.tanh(v) * float(w) for v, w in zip(times(s, net.p["pool_w"]), net.p["pool_v"][:, 0])) for s in states]
        share = [math.exp(e - max(energy)) for e in energy]
        pooled = [sum(a * s[j] for a, s in zip(share, states)) / sum(share) for j in range(2 * k)]
        assert logit == pytest.approx(sum(a * float(w) for a, w in zip(pooled, net.p["out_w"][:, 0])) + float(net.p["out_b"][0]), rel=1e-3, abs=1e-4)


def test_quality_column_equals_its_rules_by_hand(spark, docs, tables):
    import math

    ensemble = quality_rules.learned(tables["documents"], tables["labels"])
    intercept, rules = ensemble
    assert rules
    measures = quality_rules.statistics(quality_rules.F.col("text"))
    rows = docs.select("doc_id", *(m.cast("double").alias(k) for k, m in measures.items()))
    found = rows.select("*", quality_rules.compiled(*ensemble).alias("_score")).collect()
    for r in found:
        total = intercept + sum(w for w, rule in rules if all(r[n] <= cut if sign == "<=" else r[n] > cut for n, sign, cut in rule))
        assert r["_score"] == pytest.approx(1 / (1 + math.exp(-total)))


@pytest.mark.parametrize("share", [0.0, 0.31, 0.5, 0.995, 1.0])
def test_percentile_of_all_values(spark, monkeypatch, share):
    from pyspark.sql import functions as F

    monkeypatch.setattr(language_models, "RANGES", 7)
    monkeypatch.setattr(language_models, "SORTED", 20)
    rows = spark.range(3000).select((F.when(F.col("id") % 5 == 0, F.lit(2.5)).when(F.col("id") % 7 > 0, F.rand(1) ** 3 * 9)).alias("x")).localCheckpoint()
    expected = rows.agg(F.percentile("x", F.lit(share))).first()[0]
    assert language_models.percentile(rows, "x", share) == pytest.approx(expected, rel=1e-12)
    assert language_models.percentile(rows.where("x > 99"), "x", share) is None
    assert language_models.percentile(rows.where("x = 2.5"), "x", share) == 2.5


def test_language_rejection_limit_is_of_all_training_texts(spark):
    from pyspark.sql import functions as F

    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.translate(F.hex(F.xxhash64("id")), "0123456789", "ghijklmnop").alias("text"), F.lit("en").alias("lang"))
    rows = language_models.identified(docs).where("not held_out")
    found = language_models.entropies(docs, language_models.learned(docs))
    limit = found.join(rows.select("doc_id"), "doc_id").agg(F.percentile("entropy", F.lit(language_models.ACCEPTED))).first()[0]
    assert {r.doc_id for r in rows.where("rejected").collect()} == {r.doc_id for r in found.join(rows.select("doc_id"), "doc_id").where(F.col("entropy") > limit).collect()}
