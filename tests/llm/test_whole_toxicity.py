"""All windows are scored, and texts of the fit are read whole."""

import numpy as np

from icebergcube.llm import toxicity


def states(net, ids):
    """By definition: each block of words runs alone over its words and its lead, one recurrence from either side."""
    n, out = len(ids), []
    e = net.p["table"][ids].sum(1)
    one = np.ones((n, 1), np.float32)
    for d in "fb":
        x = (e @ net.p[f"w{d}"] + net.p[f"c{d}"])[:, None]
        s = np.zeros((n, toxicity.HIDDEN), np.float32)
        for k in range(0, n, toxicity.BLOCK):
            end = min(n, k + toxicity.BLOCK)
            a, b = (max(0, k - toxicity.LEAD), end) if d == "f" else (k, min(n, end + toxicity.LEAD))
            s[k:end] = net._pass(x[a:b], one[a:b], d, False)[0][k - a : end - a, 0]
        out.append(s)
    return np.concatenate(out, 1)


def test_all_windows_scored():
    rng = np.random.default_rng(4)
    net = toxicity.Net.fresh(2, rng.standard_normal(toxicity.WORD_ROWS + toxicity.CHAR_ROWS).astype(np.float32))
    sizes = (90, 1, 0, 31, 32, 33, 2500, 0, 5, 64, 65, 47, 48, 49)
    texts = [" ".join(f"w{x}" for x in rng.integers(0, 500, n)).encode() for n in sizes]
    offsets = np.concatenate([[0], np.cumsum([len(t) for t in texts])])
    ids, row = toxicity.features(np.frombuffer(b"".join(texts), np.uint8), offsets)
    logits = toxicity.Sweep(net)(ids, np.bincount(row, minlength=len(texts)))
    got = toxicity.Scorer(net)(np.frombuffer(b"".join(texts), np.uint8), offsets)
    for r, score in enumerate(got):
        own = ids[row == r]
        best = net.p["bias"][0]
        if len(own):
            s = states(net, own)
            a, q = np.exp(s @ net.p["att"]), s @ net.p["out"]
            runs = [slice(k, k + toxicity.WINDOW) for k in range(max(1, len(own) - toxicity.WINDOW + 1))]
            want = [(a[w] * q[w]).sum() / a[w].sum() + net.p["bias"][0] for w in runs]
            assert np.allclose(logits[row == r][: len(runs)], want, atol=1e-4) and np.isneginf(logits[row == r][len(runs) :]).all()
            best = max(want)
        assert abs(toxicity.sigmoid(best) - score) < 1e-4


def test_gradients():
    """Backward against differences of the loss, for one parameter of each kind."""
    rng = np.random.default_rng(3)
    net = toxicity.Net.fresh(1, np.zeros(toxicity.WORD_ROWS + toxicity.CHAR_ROWS, np.float32))
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    clip = toxicity.LEAD + toxicity.WINDOW + toxicity.LEAD
    e, mask = rng.standard_normal((clip, 5, toxicity.EMBED)), np.ones((clip, 5))
    mask[: toxicity.LEAD, 0] = mask[-toxicity.LEAD :, 1] = 0
    mask[toxicity.LEAD + 6 :, 2] = 0
    weight = rng.standard_normal(5)
    loss = lambda: float((net.run(e, mask)[0] * weight).sum())
    g = net.backward(net.run(e, mask, True)[1], weight)
    for name in ("out", "att", "bias", "wf", "wb", "uf", "ub", "cf", "cb"):
        at = tuple(rng.integers(0, n) for n in net.p[name].shape)
        old, step = net.p[name][at], 1e-3
        net.p[name][at] = old + step
        up = loss()
        net.p[name][at] = old - step
        down = loss()
        net.p[name][at] = old
        assert abs((up - down) / (2 * step) - g[name][at]) < 2e-3 * max(1, abs(g[name][at])), name
    at = (toxicity.LEAD + 3, 4, 2)
    e[at] += 1e-3
    up = loss()
    e[at] -= 2e-3
    assert abs((up - loss()) / 2e-3 - g["values"][3, 4, 2]) < 2e-3


def test_fit_reads_whole_texts(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(toxicity, "fit", lambda texts, count, label, **_: seen.extend(bytes(t) for t in texts))
    text = "clean words " * 3000 + "the end"
    docs = spark.createDataFrame([(i, text) for i in range(40)], "doc_id long, text string")
    toxicity.train(docs, spark.createDataFrame([(i, i % 2) for i in range(40)], "doc_id long, toxic int"))
    assert seen and all(t == text.encode() for t in seen)
