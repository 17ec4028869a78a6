"""The trained models against plain versions: the field's gradient, words off the list, naive Bayes ratios and the
dual of the hinge loss."""

import random

import numpy as np

from livejoin.llm import quality, toxicity


def field(seed=0, n=14):
    r = np.random.default_rng(seed)
    chain, y = np.sort(r.integers(0, 4, n)), r.integers(0, 2, n).astype(float)
    places = r.integers(0, 5, (2, n)).astype(np.int32)
    weights = {"bias": r.normal(size=1), "hash": np.zeros(1 << toxicity.BITS), "move": r.normal(size=(2, 2)), "begin": r.normal(size=2)}
    weights["hash"][:5] = r.normal(size=5)
    return places, chain, y, weights


def test_gradient_of_the_field_against_differences():
    places, chain, y, weights = field()
    slope, bend, value = toxicity.slopes(places, chain, y, weights)
    for name, w in weights.items():
        for at in [k for k in np.ndindex(w.shape) if name != "hash" or k[0] < 6]:
            moved = {k: v.copy() for k, v in weights.items()}
            moved[name][at] += 1e-6
            up = toxicity.slopes(places, chain, y, moved)[2]
            assert abs((up - value) / 1e-6 - slope[name][at]) < 1e-4, (name, at)
            assert bend[name][at] >= 0


def test_fitting_raises_the_likelihood():
    places, chain, y, _ = field(3, 200)
    start = toxicity.fit_field(places, chain, y, rounds=0)
    fitted = toxicity.fit_field(places, chain, y, rounds=25)
    assert toxicity.slopes(places, chain, y, fitted)[2] > toxicity.slopes(places, chain, y, start)[2] + 50


def test_long_sentences_are_cut_and_kept():
    chain = np.array([0] * 700 + [3] * 10)
    cut = toxicity._cut(chain)
    assert np.bincount(cut).tolist() == [256, 256, 188, 10] and len(toxicity._cut(chain[:0])) == 0


def test_words_off_the_list_are_tagged():
    """Endings and neighbours of labelled words carry over to a word that no sampled document has."""
    r = random.Random(1)
    plain = ["tree", "house", "river", "stone", "paper", "cloud", "green", "window"]
    bad = [a + "zork" for a in ("ab", "cen", "dil", "fem", "gor", "hul", "jin", "kap", "lom", "nar")]
    sample = []
    for k in range(400):
        words = [r.choice(plain) for _ in range(12)]
        if k % 4 == 0:
            words[r.randrange(12)] = r.choice(bad)
        sample.append((" ".join(words) + ".", int(k % 4 == 0)))
    model = toxicity.fit(sample)
    hasher = toxicity.WordHasher(toxicity.alnum_table())
    raw = np.frombuffer(b"tree house puvzork river. stone paper cloud.", np.uint8)
    offs = np.array([0, len(raw)])
    starts, _, words, first = hasher(offs, raw)
    forms = toxicity._forms(hasher, words)
    assert not toxicity._ranked(forms, model).any()
    p = toxicity._marginals(forms, toxicity.sentences(raw, offs, starts, first), model)
    assert p.argmax() == 2 and p[2] > 0.5 and np.delete(p, 2).max() < 0.1


def test_ratios_of_naive_bayes():
    rows, y = [np.array([0, 1]), np.array([1, 2]), np.array([2])], np.array([1, 1, 0])
    one, zero = np.array([1, 2, 1, 0]) + 1.0, np.array([0, 0, 1, 0]) + 1.0
    assert np.allclose(quality.log_count_ratios(rows, y, 4), np.log(one / one.sum()) - np.log(zero / zero.sum()))


def test_dual_coordinate_descent_reaches_the_minimum():
    """Its objective is that of a plain descent along sub-gradients, and no point nearby is better."""
    r = np.random.default_rng(2)
    rows = [np.sort(r.choice(12, 4, replace=False)) for _ in range(60)]
    values = [r.normal(size=4) for _ in rows]
    y = (np.array([v.sum() for v in values]) + r.normal(size=60) > 0).astype(int)
    dense = np.zeros((60, 13))
    for k, (at, v) in enumerate(zip(rows, values, strict=True)):
        dense[k, at] = v
    dense[:, 12] = 1.0
    sign = np.where(y > 0, 1.0, -1.0)

    def cost(w):
        return w @ w / 2 + np.maximum(0, 1 - sign * (dense @ w)).sum()

    w = quality.dual_coordinate_descent(rows, values, y, 12, rounds=400)
    plain = np.zeros(13)
    best = cost(plain)
    for k in range(1, 20001):
        slope = plain - (dense * (sign * (sign * (dense @ plain) < 1))[:, None]).sum(axis=0)
        plain = plain - slope / (k + 10)
        best = min(best, cost(plain))
    assert cost(w) <= best * 1.001 and all(cost(w + 1e-2 * r.normal(size=13)) >= cost(w) - 1e-9 for _ in range(50))
