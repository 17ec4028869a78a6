"""Toxic spans by a linear-chain conditional random field over words, and document scores from its marginals.

Token labels come from document labels: words and word beginnings that mark toxic documents of the sample,
beyond what chance explains, form a list, chosen greedily so that words that only accompany a marker are left
out; a token of a toxic document that is on the list is labelled toxic.  The field has two states.  Its emissions
look, for every word, at hashed features: the word, its beginnings, its ending, its length and both neighbours.  The
list only labels; words off it are tagged by what they share with labelled ones.  Forward-backward gives each word's marginal.  Sentences (ended by . ! ? or a line feed) are the chains.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.llm.quality import sigmoid_fit
from livejoin.llm.sample import SAMPLE, labelled_sample
from livejoin.llm.text import WordHasher, alnum_table, distinct, mix, row_slices, string_bytes

LIST_SIZE = 400
COVER = 4  # choices that may explain one toxic document
BEGINNINGS = (4, 5, 6)  # bytes
ENDING = 3
_TEMPLATES = 5 + len(BEGINNINGS)
BITS = 18  # of the hashed features' table
CHAIN = 256  # words: longer sentences are cut into chains of this length for fitting, none for scoring
FIELD_DOCS = 1500  # sampled documents that the field is fitted on, at most, half of them toxic where there are enough
BIAS = -4.0  # where the score of a word without known features starts
SPAN_AT = 0.5


def sentences(raw: np.ndarray, offs: np.ndarray, starts: np.ndarray, first: np.ndarray) -> np.ndarray:
    """The number of the sentence that each word stands in, counted over all the texts."""
    data = raw[offs[0] : offs[-1]]
    ends = (data == 10) | (data == 46) | (data == 33) | (data == 63)
    total = np.concatenate([[0], np.cumsum(ends)])[starts]
    new = np.zeros(len(starts), np.int64)
    if len(starts):
        new[1:] = total[1:] != total[:-1]
        heads = first[:-1][np.diff(first) > 0]
        new[heads] = 1
    return np.cumsum(new) - 1


def forward_backward(emit: np.ndarray, chain: np.ndarray, move: np.ndarray, begin: np.ndarray):
    """Marginals of state 1, pair marginals summed over all steps, sums at chain starts, and the log partition.

    emit: score of state 1 against state 0 of each word; chain: its (ascending) chain; move[i, j]: score of a
    step from i to j; begin[i]: of a start in i.  Chains are stepped through together.
    """
    n = len(emit)
    if n == 0:
        return np.zeros(0), np.zeros((2, 2)), np.zeros(2), 0.0
    heads = np.flatnonzero(np.concatenate([[True], chain[1:] != chain[:-1]]))
    sizes = np.diff(np.concatenate([heads, [n]]))
    order = np.argsort(-sizes, kind="stable")
    heads, sizes = heads[order], sizes[order]
    active = np.searchsorted(-sizes, -np.arange(sizes[0]), "left")  # chains longer than t
    local = np.ones((n, 2))
    local[:, 1] = np.exp(np.clip(emit, -30, 30))
    step, start = np.exp(move), np.exp(begin)
    alpha, scale, beta = np.empty((n, 2)), np.empty(n), np.ones((n, 2))
    a = start * local[heads]
    for t, k in enumerate(active):
        at = heads[:k] + t
        if t:
            a = (alpha[at - 1] @ step) * local[at]
        s = a.sum(axis=1)
        alpha[at], scale[at] = a / s[:, None], s
    for t in range(len(active) - 2, -1, -1):
        at = heads[: active[t + 1]] + t
        beta[at] = (local[at + 1] * beta[at + 1]) @ step.T / scale[at + 1][:, None]
    both = alpha * beta
    p = both[:, 1] / both.sum(axis=1)
    inner = np.ones(n, bool)
    inner[heads] = False
    at = np.flatnonzero(inner)
    pair = step * (alpha[at - 1].T @ (local[at] * beta[at] / scale[at][:, None]))
    return p, pair, np.array([len(heads) - p[heads].sum(), p[heads].sum()]), float(np.log(scale).sum())


def hashed(forms: list[np.ndarray], chain: np.ndarray) -> np.ndarray:
    """(templates, words): for each word the places of its features in the table; forms are those of `_forms`."""
    words = forms[0]
    inner = chain[1:] == chain[:-1]
    before, after = np.zeros_like(words), np.zeros_like(words)
    before[1:] = np.where(inner, words[:-1], np.uint64(0))
    after[:-1] = np.where(inner, words[1:], np.uint64(0))
    rows = [*forms, before, after]
    return np.stack([(mix(f + np.uint64(k * 0x9E3779B97F4A7C15 % 2**64)) >> np.uint64(64 - BITS)).astype(np.int32) for k, f in enumerate(rows)])


def _emissions(places: np.ndarray, weights: dict) -> np.ndarray:
    e = np.full(places.shape[1], weights["bias"][0])
    for at in places:
        e += weights["hash"][at]
    return e


def slopes(places: np.ndarray, chain: np.ndarray, y: np.ndarray, weights: dict) -> tuple[dict, dict, float]:
    """(gradient, its rough curvature, value) of the log-likelihood of the states y; places: of the hashed features."""
    e = _emissions(places, weights)
    p, pairs, starts, partition = forward_backward(e, chain, weights["move"], weights["begin"])
    same = chain[1:] == chain[:-1]
    heads = np.flatnonzero(np.concatenate([[True], ~same])) if len(chain) else np.zeros(0, int)
    seen_pairs = np.array([[((y[:-1] == i) & (y[1:] == j) & same).sum() for j in (0, 1)] for i in (0, 1)], float)
    seen_heads = np.array([(y[heads] == 0).sum(), (y[heads] == 1).sum()], float)
    value = float((y * e).sum() + (seen_pairs * weights["move"]).sum() + (seen_heads * weights["begin"]).sum()) - partition

    def summed(d: np.ndarray) -> dict:
        table = np.zeros(1 << BITS)
        for at in places:
            table += np.bincount(at, d, 1 << BITS)
        return {"bias": np.array([d.sum()]), "hash": table}

    slope, bend = summed(y - p), summed(p * (1 - p))
    return slope | {"move": seen_pairs - pairs, "begin": seen_heads - starts}, bend | {"move": pairs, "begin": starts}, value


def fit_field(places: np.ndarray, chain: np.ndarray, y: np.ndarray, rounds: int = 25, ridge: float = 0.1) -> dict:
    """Weights that raise the penalised likelihood of the states y: exact gradients, each coordinate's step measured
    by its curvature and shared among the features that fire together."""
    weights = {"bias": np.array([BIAS]), "hash": np.zeros(1 << BITS), "move": np.zeros((2, 2)), "begin": np.zeros(2)}
    for _ in range(rounds if len(y) else 0):
        slope, bend, _ = slopes(places, chain, y, weights)
        for k, g in slope.items():
            pull = ridge * (weights[k] - (BIAS if k == "bias" else 0.0))
            weights[k] = weights[k] + np.clip((g - pull) / (len(places) * 0.5 * bend[k] + ridge), -1.0, 1.0)
    return weights


def word_list(docs: list[np.ndarray], y: np.ndarray, size: int = LIST_SIZE, least: float = 9.0, rare: int = 3) -> np.ndarray:
    """Hashes of words and word beginnings that mark toxic documents, best first.

    docs has the distinct hashes of each document.  Each choice is the hash with the largest log-likelihood
    gain over the base rate among the toxic documents that fewer than COVER earlier choices explain; `least` is the gain at
    which the search stops; hashes of fewer than `rare` toxic documents, or of documents that are mostly clean
    among those not explained, are not looked at.
    """
    none = np.zeros(0, np.uint64)
    bad = [d for d, t in zip(docs, y, strict=True) if t == 1]
    every = np.sort(np.concatenate(bad)) if bad else none
    many = every[: len(every) - rare + 1][every[rare - 1 :] == every[: len(every) - rare + 1]] if len(every) >= rare else none
    vocabulary = distinct(many)
    base = min(max(float(y.mean()) if len(y) else 0.5, 1e-3), 1 - 1e-3)

    def known(rows: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        at = [_look_up(r, vocabulary, np.arange(1, len(vocabulary) + 1)) for r in rows]
        at = [r[r > 0] - 1 for r in at]
        return np.concatenate([np.zeros(0, np.int64), *at]), np.repeat(np.arange(len(at)), [len(r) for r in at])

    clean_count = np.bincount(known([d for d, t in zip(docs, y, strict=True) if t != 1])[0], minlength=len(vocabulary)).astype(float)
    places, owner = known(bad)
    out: list[int] = []
    covered = np.zeros(len(bad), np.int64)
    while len(out) < size and len(places):
        k = np.bincount(places, minlength=len(vocabulary)).astype(float)
        n = k + clean_count
        share = np.clip(k / np.maximum(n, 1), 1e-9, 1 - 1e-9)
        gain = np.where(share >= max(0.5, 2 * base), k * np.log(share / base) + clean_count * np.log((1 - share) / (1 - base)), 0)
        best = int(gain.argmax())
        if gain[best] < least:
            break
        out.append(vocabulary[best])
        covered[owner[places == best]] += 1
        left = (covered[owner] < COVER) & (places != best)
        places, owner = places[left], owner[left]
    return np.array(out, np.uint64)


def _look_up(words: np.ndarray, keys: np.ndarray, ranks: np.ndarray) -> np.ndarray:
    if not len(keys):
        return np.zeros(len(words), np.int64)
    at = np.minimum(np.searchsorted(keys, words), len(keys) - 1)
    return np.where(keys[at] == words, ranks[at], 0)


def _forms(hasher: WordHasher, words: np.ndarray) -> list[np.ndarray]:
    """The words' hashes, those of their beginnings and endings, and their lengths."""
    return [words, *(hasher.prefixes(k) for k in BEGINNINGS), hasher.suffixes(ENDING), np.minimum(hasher.lengths(), 15).astype(np.uint64)]


def _ranked(forms: list[np.ndarray], model: dict) -> np.ndarray:
    """The place on the list, plus 1, of each word's first form that is on it, or 0."""
    out = np.zeros(len(forms[0]), np.int64)
    for form in forms[: 1 + len(BEGINNINGS)]:
        out = np.where(out > 0, out, _look_up(form, model["keys"], model["ranks"]))
    return out


def _document_terms(p: np.ndarray, first: np.ndarray) -> np.ndarray:
    """log of the odds that some word of the text is toxic, taking the marginals as independent."""
    none = np.concatenate([[0.0], np.cumsum(np.log1p(-np.clip(p, 0, 1 - 1e-9)))])
    none = np.minimum(none[first[1:]] - none[first[:-1]], -1e-9)
    return np.log(-np.expm1(none)) - none


def _cut(chain: np.ndarray) -> np.ndarray:
    """Chains of at most CHAIN words, numbered anew."""
    if not len(chain):
        return chain
    new = np.concatenate([[True], chain[1:] != chain[:-1]])
    heads = np.flatnonzero(new)
    within = np.arange(len(chain)) - np.repeat(heads, np.diff([*heads, len(chain)]))
    return np.cumsum(new | (within % CHAIN == 0)) - 1


def fit(sample: list[tuple[str, int]], field_docs: int = FIELD_DOCS) -> dict:
    """The word list, the field's weights and the calibration of document scores.

    A fifth of the sample calibrates; the rest gives the list, and at most `field_docs` of it the field: all sentences
    of these documents, the toxic ones first up to half.
    """
    hasher = WordHasher(alnum_table())
    parsed = []
    for text, y in sample:
        raw = np.frombuffer(text.encode(), np.uint8)
        offs = np.array([0, len(raw)])
        starts, _, words, first = hasher(offs, raw)
        parsed.append((_forms(hasher, words), sentences(raw, offs, starts, first), y))
    y = np.array([p[2] for p in parsed], np.int64)
    part = np.arange(len(y)) % 5 == 0
    if len(set(y[part].tolist())) < 2 or len(set(y[~part].tolist())) < 2:
        part[:] = False
    use = [p for p, held in zip(parsed, part, strict=True) if not held]
    forms = [distinct(np.concatenate(p[0][: 1 + len(BEGINNINGS)])) for p in use]
    keys = word_list([f[f > 0] for f in forms], y[~part])
    order = np.argsort(keys)
    model = {"keys": keys[order], "ranks": order + 1}
    toxic, clean = [p for p in use if p[2] == 1], [p for p in use if p[2] != 1]
    half = min(len(toxic), max(field_docs // 2, field_docs - len(clean)))
    places, chains, states, at = [np.zeros((_TEMPLATES, 0), np.int32)], [np.zeros(0, np.int64)], [np.zeros(0)], 0
    for own, s, label in toxic[:half] + clean[: field_docs - half]:
        ranked, chain = _ranked(own, model), _cut(s)
        places.append(hashed(own, s))
        chains.append(chain + at)
        states.append(((ranked > 0) & (label == 1)).astype(float))
        at += int(chain[-1]) + 1 if len(chain) else 0
    model["weights"] = fit_field(np.concatenate(places, axis=1), np.concatenate(chains), np.concatenate(states))
    if len(set(y.tolist())) < 2:
        share = min(max(float(y.mean()) if len(y) else 0.5, 1e-3), 1 - 1e-3)
        return model | {"a": 0.0, "b": float(np.log(share / (1 - share)))}
    tuned = part if part.any() else ~part
    x = _terms_of([p for p, held in zip(parsed, tuned, strict=True) if held], model)
    a, b = sigmoid_fit(np.clip(x, -12, 12), y[tuned])
    return model | {"a": a, "b": b}


def _terms_of(parsed: list[tuple], model: dict, step: int = 400) -> np.ndarray:
    """The term of each parsed text, many texts at a time."""
    out = [np.zeros(0)]
    for k in range(0, len(parsed), step):
        part = parsed[k : k + step]
        forms = [np.concatenate(f) for f in zip(*(p[0] for p in part), strict=True)]
        sizes = np.array([len(p[1]) for p in part])
        shift = np.concatenate([[0], np.cumsum([p[1][-1] + 1 if len(p[1]) else 0 for p in part])])
        chain = np.concatenate([p[1] + s for p, s in zip(part, shift, strict=False)])
        out.append(_document_terms(_marginals(forms, chain.astype(np.int64), model), np.concatenate([[0], np.cumsum(sizes)])))
    return np.concatenate(out)


def _marginals(forms: list[np.ndarray], chain: np.ndarray, model: dict) -> np.ndarray:
    weights = model["weights"]
    return forward_backward(_emissions(hashed(forms, chain), weights), chain, weights["move"], weights["begin"])[0]


_SPANS = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("p", pa.float64())]))


def _tagger(shared, span_at: float):
    def tag(batches):
        model, hasher = shared.value, WordHasher(alnum_table())
        for batch in batches:
            offs, raw = string_bytes(batch.column(1))
            for i, j in row_slices(offs):
                part = offs[i : j + 1]
                starts, ends, words, first = hasher(part, raw)
                p = _marginals(_forms(hasher, words), sentences(raw, part, starts, first), model)
                x = np.clip(_document_terms(p, first), -12, 12)
                score = 1 / (1 + np.exp(-np.clip(model["a"] * x + model["b"], -30, 30)))
                spans: list[list[dict]] = [[] for _ in range(j - i)]
                over = np.flatnonzero(p >= span_at)
                for w, d in zip(over, np.searchsorted(first, over, "right") - 1, strict=True):
                    base = int(part[d] - part[0])
                    own, a, b = spans[d], int(starts[w]) - base, int(ends[w]) - base
                    if own and w - 1 == before:
                        own[-1]["end"], own[-1]["p"] = b, max(own[-1]["p"], float(p[w]))
                    else:
                        own.append({"start": a, "end": b, "p": float(p[w])})
                    before = w
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), pa.array(score), pa.array(spans, _SPANS)], ["doc_id", "score", "spans"])

    return tag


def toxicity(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label: str = "toxic", parts: int = 3, rest: int = 1, sample: int = SAMPLE, span_at: float = SPAN_AT, field_docs: int = FIELD_DOCS) -> DataFrame:
    """One row for each row of `docs`: doc_id, score (probability of label 1) and the toxic spans, in bytes of
    the text's UTF-8, with their largest marginal.

    Fitted on at most `sample` labelled documents whose crc32(id) mod `parts` is not `rest`, the field's weights on at
    most `field_docs` of them; only the text is an input.  Null, empty and wordless texts have no spans and the lowest score; equal texts score alike.
    With no labels of both classes every score is the share of class 1, or one half.
    """
    model = fit(labelled_sample(docs, labels, label, parts, rest, sample, id_col, text_col), field_docs)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(
        _tagger(shared, span_at), "doc_id long, score double, spans array<struct<start:long,end:long,p:double>>"
    )
