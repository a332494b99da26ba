import numpy as np
import pytest
from pyspark.sql import functions as F

from tilefathom.llm import gru, language_id, quality, toxicity
from tilefathom.llm import textkernel as K
from tilefathom.llm.gru import byte_matrix
from tilefathom.llm.queries import op1_language_id, op6_toxicity, op9_quality
from tilefathom.llm.samples import crc_fold

from .brute import fold


def held_out(spark, sf, frame, folds, which, label):
    rows = frame.collect()
    labels = {r.doc_id: r[label] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    assert len(rows) == spark.read.parquet(f"{sf}/documents.parquet").count()
    assert all(r.held_out == (fold(r.doc_id, folds) == which) and 0 <= r.score <= 1 for r in rows)
    return [(r.predicted, labels[r.doc_id]) for r in rows if r.held_out and r.doc_id in labels]


def accuracy(pairs):
    return sum(a == b for a, b in pairs) / len(pairs)


def test_language(spark, sf):
    rows = op1_language_id(spark, sf).collect()
    truth = {r.doc_id: r.lang for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    assert all(r.held_out == (fold(r.doc_id, 5) == 0) and 0 <= r.score <= 1 for r in rows)
    own = [(r.lang_pred, truth[r.doc_id]) for r in rows if r.held_out]
    assert len(rows) == len(truth) and accuracy(own) >= 0.98


def test_toxicity_small(spark, sf):
    pairs = held_out(spark, sf, op6_toxicity(spark, sf), 3, 1, "toxic")  # 33 toxic texts to learn from
    assert accuracy(pairs) >= 0.84 and sum(a for a, b in pairs if not b) <= 0.02 * len(pairs)


def test_toxicity(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    network = toxicity.train(docs, labels, crc_fold("doc_id", 3) != 1)
    own = docs.join(labels, "doc_id").filter(crc_fold("doc_id", 3) == 1)
    pairs = [(int(r.score >= 0.7), r.toxic) for r in toxicity.score(own, network).join(labels, "doc_id").collect()]
    assert accuracy(pairs) >= 0.97
    assert sum(a for a, b in pairs if b) >= 0.8 * sum(b for _, b in pairs)


@pytest.mark.parametrize("each_class", [60, 1000])
def test_toxicity_curve_rests_on_all_texts(monkeypatch, each_class):
    """Each text's margin comes from a network that has not seen it, at every size of the sample."""
    y = np.arange(2 * each_class) % 2
    texts = [str(i).encode() for i in range(len(y))]
    network, seen, scored, curve = toxicity.ToxicityNetwork(), [], [], []
    monkeypatch.setattr(network, "_learn", lambda which, *a: seen.append(set(which.tolist())) or [])
    monkeypatch.setattr(network, "text_margins", lambda own: scored.append({int(t) for t in own}) or np.array([float(t) for t in own]))
    monkeypatch.setattr(toxicity, "platt", lambda margin, y, weight: curve.append(margin) or (1.0, 0.0))
    network.fit(texts, y)
    assert sorted(i for part in scored for i in part) == list(range(len(y))) and not any(a & b for a, b in zip(scored, seen, strict=False))
    assert seen[-1] == set(range(len(y))) and curve[0].tolist() == list(range(len(y)))


def test_quality(spark, sf):
    assert accuracy(held_out(spark, sf, op9_quality(spark, sf), 5, 0, "quality")) >= 0.94


EDGES = [(1, None), (2, ""), (3, "12 -- 34"), (4, "a"), (5, "word " * 9000), (6, "é" * 40_000), (6, "é" * 40_000), (None, "the of and")]


def test_edges(spark):
    docs = spark.createDataFrame([(i, t, "en" if (i or 0) % 2 else None) for i, t in EDGES], "doc_id long, text string, lang string")
    labels = spark.createDataFrame([(4, 1, 1), (5, 0, 0), (None, 1, 1), (6, None, None), (2, 1, 0)], "doc_id long, quality int, toxic int")
    network = language_id.train(docs, F.lit(True))
    got = [(r.doc_id, r.lang_pred) for r in language_id.identify(docs, network).collect()]
    assert sorted(got, key=str) == sorted([(1, "und"), (2, "und"), (3, "und"), (4, "en"), (5, "en"), (6, "en"), (6, "en"), (None, "en")], key=str)
    assert {r.lang_pred for r in language_id.identify(docs, language_id.train(docs, F.lit(False))).collect()} == {"und"}
    for module, column in ((toxicity, "toxic"), (quality, "quality")):
        model = module.train(docs, labels, F.lit(True), column)
        rows = module.score(docs, model).collect()
        assert len(rows) == len(EDGES) and all(0 <= r.score <= 1 for r in rows)
        assert module.train(docs, labels.limit(0), F.lit(True), column) is None
        assert module.score(docs, None).count() == len(EDGES)
        assert module.score(docs.limit(0), model).count() == 0
    assert toxicity.without_toxic(docs, None).count() == len(EDGES)
    assert language_id.identify(docs.limit(0), network).count() == 0


def gradient_error(params, loss, grads, rng, tries=25):
    worst = 0.0
    for key in params:
        flat = params[key].reshape(-1)
        for i in rng.choice(flat.size, min(tries, flat.size), replace=False):
            old, step = flat[i], 1e-2
            flat[i] = old + step
            up = loss()
            flat[i] = old - step
            down = loss()
            flat[i] = old
            worst = max(worst, abs((up - down) / (2 * step) - grads[key].reshape(-1)[i]))
    return worst


class Catch:
    def update(self, params, grads):
        self.grads = {k: np.array(v) for k, v in grads.items()}


@pytest.mark.parametrize("which", ["language", "toxicity"])
def test_backpropagation(which):
    rng = np.random.default_rng(0)
    text = b"some words of mixed length in a row and a few more"
    words = K.words_of(np.frombuffer(text, np.uint8), np.array([0, len(text)]))
    catch = Catch()
    if which == "language":
        net = language_id.ByteNetwork(["a", "b"], hidden=4)
        start, length, _ = language_id.units(words)
        data, mask = byte_matrix(words.data, start, length)
        run = lambda: net.train_batch(data, mask, np.arange(len(start)) % 2, np.ones(len(start)), catch)
    else:
        net = toxicity.ToxicityNetwork(chars=3, hidden=3, width=2, attention=3)
        items = toxicity.Items(words, size=5, stride=2)
        for kind, hashes in items.keys.items():
            net.set_table(kind, np.unique(hashes)[::2], 0.3)
        run = lambda: net.train_batch(items, items.window, items.stop, (np.arange(len(items.window)) % 2).astype(np.float32), catch)
    run()
    grads = catch.grads
    assert gradient_error(net.p, run, grads, rng) < 2e-3


def test_positions_are_labelled(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    network = language_id.train(docs, crc_fold("doc_id", 5) != 0, texts_a_language=30, most_units=8000)
    text = "the thing and of\nqueción ñ"
    labels = language_id.position_labels(network, text)
    assert len(labels) == len(text.encode()) and labels[3] is None and all(x for i, x in enumerate(labels) if text.encode()[i : i + 1].strip())


# -- plain versions, text by text and step by step


def plain_gru(p, name, gates, reverse=False):
    hidden = len(gates[0]) // 3
    state, out = np.zeros(hidden), [None] * len(gates)
    for t in range(len(gates) - 1, -1, -1) if reverse else range(len(gates)):
        x, r = gates[t] + p[f"{name}.b"], state @ p[f"{name}.U"]
        z, reset = (1 / (1 + np.exp(-(x[i * hidden : (i + 1) * hidden] + r[i * hidden : (i + 1) * hidden]))) for i in (0, 1))
        state = (1 - z) * np.tanh(x[2 * hidden :] + reset * r[2 * hidden :]) + z * state
        out[t] = state
    return out


def double(params):
    return {k: v.astype(float) for k, v in params.items()}


TEXTS = ["the thing and of it", "Kappa  lambda-mu\n\nword WORD the", "x" * 60 + " end", "é " + "longer words " * 45, ""]


def test_language_equals_a_plain_forward_pass(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    network = language_id.train(docs, crc_fold("doc_id", 5) != 0, texts_a_language=20, most_units=4000)
    p = double(network.p)
    frame = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    for r in language_id.identify(frame, network).collect():
        total, n = np.zeros(len(network.languages)), 0
        for word in TEXTS[r.doc_id].encode().split():
            for unit in [word[i : i + 24] for i in range(0, len(word), 24)]:
                both = [plain_gru(p, side, [p[f"{side}.E"][c] for c in unit], side == "b") for side in ("f", "b")]
                for f, b in zip(*both, strict=True):
                    e = np.exp(np.concatenate([f, b]) @ p["O"] + p["o"])
                    total, n = total + e / e.sum(), n + 1
        if n:
            assert np.allclose(r.probabilities, total / n, atol=2e-4)
            assert r.lang_pred == network.languages[int(np.argmax(r.probabilities))] and abs(r.score - max(r.probabilities)) < 1e-9
        else:
            assert (r.lang_pred, r.score) == ("und", 0.0)


def test_toxicity_equals_a_plain_forward_pass(spark, sf):
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    network = toxicity.train(docs, labels, crc_fold("doc_id", 3) != 1, texts_a_class=40)
    p = double(network.p)
    frame = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    for r in toxicity.score(frame, network).collect():
        data = np.frombuffer(TEXTS[r.doc_id].encode(), np.uint8)
        items = toxicity.Items(K.words_of(data, np.array([0, len(data)]), K.ALPHANUMERIC))
        vectors = []
        for i, (a, n) in enumerate(zip(items.start, items.length, strict=True)):
            unit = items.data[a : a + n]
            ends = plain_gru(p, "cf", [p["cf.E"][c] for c in unit])[-1], plain_gru(p, "cb", [p["cb.E"][c] for c in unit], True)[0]
            vectors.append(np.concatenate([*ends, *(p[kind][network.slots(kind, keys[i : i + 1])[0]] for kind, keys in items.keys.items())]))
        best = -20.0
        for a, b in zip(items.window, items.stop, strict=True):
            f, back = (plain_gru(p, f"w{s}", [v @ p[f"w{s}.X"] for v in vectors[a:b]], s == "b") for s in ("f", "b"))
            states = np.array([np.concatenate(x) for x in zip(f, back, strict=True)])
            weight = np.exp(np.tanh(states @ p["A"] + p["a"]) @ p["v"])
            best = max(best, float((weight / weight.sum()) @ states @ p["o"] + p["o0"][0]))
        slope, offset = network.curve
        assert r.n_windows == len(items.window)
        if len(items.window):
            assert abs(r.score - 1 / (1 + np.exp(-(slope * best + offset)))) < 1e-3


def test_quality_solves_the_hinge_problem():
    """The optimum's conditions: a text outside the margin has no weight, one inside has all of it; and weights and ratios by their definitions."""
    rng = np.random.default_rng(3)
    rows = [np.unique(rng.integers(0, 40, rng.integers(1, 12)) + 20 * (i % 2)) for i in range(60)]
    y = np.arange(60) % 2
    y[:6] = 1 - y[:6]
    model = quality.SupportVectors(64)
    model.fit(rows, y, epochs=4000, mix=1.0)
    counts = [sum((np.isin(np.arange(64), r) for r, label in zip(rows, y, strict=True) if label == c), np.ones(64)) / ((y == c).sum() + 2) for c in (0, 1)]
    ratio, sign = np.log(counts[1] / counts[0]), np.where(y == 1, 1, -1)
    w = sum((a * s * np.where(np.isin(np.arange(64), r), ratio, 0) for a, s, r in zip(model.dual, sign, rows, strict=True)), np.zeros(64))
    assert np.allclose(w * ratio, model.weights, atol=1e-6) and abs((model.dual * sign).sum() - model.bias) < 1e-6
    margin = sign * [model.weights[r].sum() + model.bias for r in rows]
    assert (model.dual >= 0).all() and (model.dual <= model.cost).all()
    assert (model.dual[margin > 1.01] < 1e-6).all() and (model.dual[margin < 0.99] > model.cost - 1e-6).all()


def test_quality_features_of_one_text():
    text = b"One two three, one two"
    words = K.words_of(np.frombuffer(text * 2, np.uint8), np.array([0, len(text), 2 * len(text)]))
    owner, feature = quality.feature_rows(words, 1 << 16, 3)
    half = quality.feature_rows(K.words_of(np.frombuffer(text, np.uint8), np.array([0, len(text)])), 1 << 16, 3)[1]
    assert feature[owner == 0].tolist() == feature[owner == 1].tolist() == half.tolist()
    grams, low = {text[i : i + 3] for i in range(len(text) - 2)}, 1 << 15
    assert (half < low).sum() == len(grams) and ((half >= low) & (half < low + (1 << 14))).sum() == 3
    assert (half >= low + (1 << 14)).sum() == 3 + 3  # four bigrams, of which "one two" twice, and three trigrams


def test_recurrent_layer_skips_only_masked_rows():
    """Rows in any order, in both directions: states and gradients are those of each row alone."""
    rng = np.random.default_rng(4)
    p = gru.init_gru(rng, "x", 3)
    length = np.array([2, 7, 1, 0, 7, 4])
    gates, mask = rng.normal(size=(7, 6, 9)).astype(np.float32), np.arange(7)[:, None] < length
    d_states = rng.normal(size=(7, 6, 3)).astype(np.float32)
    for order in (np.arange(6), np.argsort(-length, kind="stable")):
        for reverse in (False, True):
            states, saved = gru.gru_forward(p, "x", gates[:, order], mask[:, order], reverse, keep=True)
            grads, alone = {}, {}
            d_gates = gru.gru_backward(p, "x", saved, mask[:, order], d_states[:, order], grads)
            for place, row in enumerate(order):
                n = length[row]
                own, kept = gru.gru_forward(p, "x", gates[:n, [row]], mask[:n, [row]], reverse, keep=True)
                d_own = d_states[:n, [row]].copy()
                if n:
                    assert np.allclose(states[:n, place], own[:, 0], atol=1e-6) and (reverse or np.allclose(states[n:, place], own[-1, 0], atol=1e-6))
                    if not reverse:
                        d_own[-1, 0] += d_states[n:, row].sum(axis=0)
                    assert np.allclose(d_gates[:n, place], gru.gru_backward(p, "x", kept, mask[:n, [row]], d_own, alone)[:, 0], atol=1e-5)
                assert not d_gates[n:, place].any()
            assert all(np.allclose(grads[k], alone[k], atol=1e-5) for k in grads)


def test_sums_at_equals_a_loop():
    rng = np.random.default_rng(5)
    for n in (0, 1, 50):
        index, rows, plain = rng.integers(0, 9, n), rng.normal(size=(n, 3)), np.ones((9, 3))
        for i, r in zip(index, rows, strict=True):
            plain[i] += r
        assert np.allclose(gru.sums_at(np.ones((9, 3)), index, rows), plain)
