import numpy as np

from sketchpress.learning import gradients as G


def test_codec_shrinks_and_never_flips():
    rng = np.random.default_rng(0)
    g, features = rng.standard_normal(5000) ** 3, np.sort(rng.choice(1 << 16, 5000, replace=False))
    code = G.encode(g[g > 0])[0]
    worst = {}
    for mode in ("exact", "small", "compressed"):
        got = G.through_codec(features, g, G.Codec(mode))
        assert (got * g >= 0).all()
        size, value = np.abs(g), np.abs(got)
        assert (value <= np.maximum.accumulate(np.sort(size))[-1] + 1e-9).all()
        worst[mode] = np.abs(got - g).sum() if mode == "exact" else np.abs(G.sent_codes(features[g > 0], code, G.Codec(mode)) - code).mean()
    assert worst["exact"] == 0 < worst["compressed"] < worst["small"]


def test_bytes_of_both_sketches():
    for mode in ("small", "compressed"):
        codec = G.Codec(mode)
        w = codec.width(12_000)
        bits = w * 32 if mode == "small" else (w / codec.lam + 2**codec.mu - 1) * 32 + w * codec.mu
        assert bits <= 12_000 * 32 / 6 + 300


def test_training(spark, small):
    rows = G.instances(spark, small)
    curve = G.train(rows, [G.Codec(m) for m in ("exact", "small", "compressed")], 8)
    loss = {(m, e): x for m, e, x, _ in curve}
    assert loss["exact", 8] < min(loss["small", 8], loss["compressed", 8]) < 0.6931
    assert all(loss["exact", e] > loss["exact", e + 1] for e in range(1, 8))


def test_exact_steps_same_as_whole_matrix(spark, tiny):
    """However the workers' documents are cut into blocks, the descent is that of the whole matrix."""
    rows = G.instances(spark, tiny)
    data = rows.toPandas()
    docs = {k: i for i, k in enumerate(sorted(set(data.doc_id)))}
    x = np.zeros((len(docs), G.FEATURES + 1))
    np.add.at(x, (data.doc_id.map(docs), data.feature), data.x)
    x[:, -1], y = 1, np.zeros(len(docs))
    y[data.doc_id.map(docs)] = data.y
    w, want = np.zeros(x.shape[1]), []
    for _ in range(4):
        w = w - 4.0 * x.T @ (1 / (1 + np.exp(-x @ w)) - y) / len(y)
        z = x @ w
        want.append((np.mean(np.logaddexp(0, z) - y * z), np.mean((z > 0) == y)))
    made = G.blocks
    for entries in (1 << 18, 100):
        G.blocks = lambda r: made(r, entries)
        try:
            got = G.train(rows, [G.Codec("exact")], 4)
        finally:
            G.blocks = made
        assert np.allclose([(x, a) for *_, x, a in got], want)


def test_squared_loss_falls(spark, tiny):
    got = [x for *_, x, _ in G.train(G.instances(spark, tiny, "length"), [G.Codec("exact")], 5, 0.5, "squared")]
    assert all(a > b for a, b in zip(got, got[1:]))
    assert len(G.train(G.embedded(spark, tiny), [G.Codec("exact")], 2, features=64)) == 2
