"""Plain versions of learned operators, written apart from the library: loops and dictionaries, one text at a time."""

import math
import re

import numpy as np
import xxhash

from mixspark.llm.minhash import shingle_set


def bag(text):
    found = set(re.findall(r"[^\W\d_]+", (text or "").lower()))
    out = {w: 1.0 for w in found}
    for n in (5, 6):
        for head in {w[:n] for w in found if len(w) > n}:
            out[head + "*"] = math.log2(1 + sum(w.startswith(head) and len(w) > n for w in found))
    return out


def newton(rows, y, ridge):
    """Penalised logistic regression, intercept last and hardly penalised."""
    x = np.column_stack([np.array(rows, float).reshape(len(y), -1), np.ones(len(y))])
    if min(y) == max(y):
        return np.append(np.zeros(x.shape[1] - 1), 12.0 if max(y) else -12.0)
    w, penalty = np.zeros(x.shape[1]), np.append(np.full(x.shape[1] - 1, ridge), 1e-6)
    objective = lambda v: np.logaddexp(0, x @ v).sum() - (x @ v) @ np.array(y, float) + (penalty * v * v).sum() / 2
    for _ in range(200):
        p = 1 / (1 + np.exp(-(x @ w)))
        gradient = x.T @ (p - y) + penalty * w
        step = np.linalg.solve(x.T @ (x * (p * (1 - p))[:, None]) + np.diag(penalty), gradient)
        size = 1.0
        while objective(w - size * step) > objective(w) and size > 1e-6:
            size /= 2
        w = w - size * step
        if abs(step).max() < 1e-11:
            break
    return w


def sigmoid(z):
    return 1 / (1 + math.exp(-max(-40, min(40, z))))


def toxicity_kinds(rows, groups):
    """Cluster number of each row by largest cosine, clusters by size; -1 for zero rows."""
    unit = [None if not any(r) else np.array(r) / math.sqrt(sum(v * v for v in r)) for r in rows]
    there = [i for i, u in enumerate(unit) if u is not None]
    if not there:
        return [-1] * len(rows)
    mean = sum(unit[i] for i in there) / len(there)
    centres = [unit[max(there, key=lambda i: (round(float(unit[i] @ mean), 12), -i))]]
    while len(centres) < groups:
        far = min(there, key=lambda i: (round(max(float(unit[i] @ c) for c in centres), 12), i))
        if max(float(unit[far] @ c) for c in centres) > 1 - 1e-12:
            break
        centres.append(unit[far])
    own = lambda i: int(np.argmax([float(unit[i] @ c) for c in centres]))
    for _ in range(20):
        label = {i: own(i) for i in there}
        sums = [sum((unit[i] for i in there if label[i] == g), np.zeros(len(centres[0]))) if g in label.values() else c for g, c in enumerate(centres)]
        centres = [s / np.linalg.norm(s) for s in sums]
    label = {i: own(i) for i in there}
    order = sorted(range(len(centres)), key=lambda g: (-sum(v == g for v in label.values()), [i for i in there if label[i] == g][:1]))
    return [order.index(label[i]) if i in label else -1 for i in range(len(rows))]


def toxicity_chain(texts, labels, groups=3):
    """texts: id to text, labels: id to 0/1, all of them within the sample. A function from a text to its probabilities."""
    seen, learned = set(), []
    for i in sorted(labels.keys() & texts.keys()):
        s = shingle_set(texts[i], 3)
        ends = {int(s[0]), int(s[-1])} if len(s) else {1 << 63}
        if not ends & seen:
            learned.append(i)
        seen |= ends
    toxic = [i for i in learned if labels[i]]
    if not toxic or len(toxic) == len(learned):
        return lambda text: [0.0] * (groups + 1)
    bags, telling = {i: bag(texts[i]) for i in learned}, []
    for term in {t for i in toxic for t in bags[i]}:
        n1, n0 = sum(term in bags[i] for i in toxic), sum(term in bags[i] for i in learned if not labels[i])
        if n1 >= 4:
            a, b, c, d = n1 + 0.5, len(toxic) - n1 + 0.5, n0 + 0.5, len(learned) - len(toxic) - n0 + 0.5
            score = math.log(a * d / (b * c)) / math.sqrt(1 / a + 1 / b + 1 / c + 1 / d)
            if score >= 4:
                telling.append((-score, term))
    vocabulary = [t for _, t in sorted(telling)[:256]]
    vector = lambda found: [found.get(t, 0.0) for t in vocabulary]
    rows = [vector(bags[i]) for i in learned]
    kind = dict(zip(toxic, toxicity_kinds([vector(bags[i]) for i in toxic], groups), strict=True))
    fold = [xxhash.xxh3_64_intdigest(texts[i] or "") % 5 for i in learned]
    models = []
    for link in [*range(groups), "toxic"]:
        y = [int(labels[i]) if link == "toxic" else int(kind.get(i, -1) == link) for i in learned]
        out = [0.0] * len(rows)
        for f in set(fold):
            w = newton([r for r, g in zip(rows, fold, strict=True) if g != f], [v for v, g in zip(y, fold, strict=True) if g != f], 0.3)
            for n, r in enumerate(rows):
                if fold[n] == f:
                    out[n] = sigmoid(float(np.dot(r, w[:-1]) + w[-1]))
        models.append(newton(rows, y, 0.3))
        rows = [[*r, p] for r, p in zip(rows, out, strict=True)]

    def probabilities(text):
        r = vector(bag(text))
        for w in models:
            r = [*r, sigmoid(float(np.dot(r, w[:-1]) + w[-1]))]
        return r[len(vocabulary) :]

    return probabilities


def quality_features(text):
    """The seventeen shape measures of a text, by counting characters and words one after the other."""
    if not text:
        return [0.0] * 17
    raw, words, lines = text.encode(), text.split(), text.split("\n")
    kinds = [0] * 7
    for b in raw:
        c = chr(b) if b < 128 else ""
        kinds[6 if not c else 0 if c.islower() else 1 if c.isupper() else 2 if c.isdigit() else 3 if c.isspace() else 4 if c in ".,;:'-?()\"" else 5] += 1
    m, damp = max(1, len(words)), lambda v: math.log1p(50 * v)
    share = lambda f: sum(map(f, words)) / m
    return [
        math.log1p(len(words)), *(damp(k / len(raw)) for k in kinds), damp(text.count("!") / len(raw)), damp(text.count("|") / len(raw)), len(set(words)) / m,
        damp(sum(a == b for a, b in zip(words, words[1:])) / m), len(raw) / m / 10, damp(share(lambda w: not w[-1].isalnum() and w[-1] not in ".,;:!?'\")")), damp(share(str.isupper)),
        damp(1 - len(set(lines)) / len(lines)), damp(max([words.count(w) for w in set(words)], default=0) / m),
    ]


def quality_scorer(texts, labels, pairs=60_000):
    """A function from a text to its score, learned from id to text and id to 0/1 (not held out, within the sample)."""
    ids = sorted(i for i in labels.keys() & texts.keys())
    x, y = np.array([quality_features(texts[i]) for i in ids]), [labels[i] for i in ids]
    mean = [float(np.mean(c)) for c in x.T]
    deviation = [max(float(np.std(c)), 1e-6) for c in x.T]
    scaled = lambda row: [max(-8.0, min(8.0, (v - m) / s)) for v, m, s in zip(row, mean, deviation, strict=True)]
    z = [scaled(r) for r in x]
    good, bad, rng = [i for i, v in enumerate(y) if v], [i for i, v in enumerate(y) if not v], np.random.default_rng(3)
    many = min(pairs, len(good) * len(bad))
    first, second = rng.choice(np.array(good), many), rng.choice(np.array(bad), many)  # the same draws as the operator's
    wins = np.array([[a - b for a, b in zip(z[i], z[j], strict=True)] for i, j in zip(first, second, strict=True)])
    w, ridge = np.zeros(17), many / 2000
    for _ in range(200):  # the preferred one wins every pair: maximise the log of sigmoid(difference)
        p = 1 / (1 + np.exp(-(wins @ w)))
        step = np.linalg.solve(wins.T @ (wins * (p * (1 - p))[:, None]) + ridge * np.eye(17), wins.T @ (1 - p) - ridge * w)
        w = w + step * min(1.0, 1.0 / abs(step).max())
        if abs(step).max() < 1e-12:
            break
    raw = [float(np.dot(r, w)) for r in z]
    order = sorted(range(len(raw)), key=lambda i: raw[i])
    right = [sum(1 for i in order[:q] if not y[i]) + sum(1 for i in order[q:] if y[i]) for q in range(len(order) + 1)]
    q = right.index(max(right))
    edge = [raw[i] for i in order]
    threshold = edge[0] - 1 if q == 0 else edge[-1] + 1 if q == len(edge) else (edge[q - 1] + edge[q]) / 2
    return lambda text: sigmoid(float(np.dot(scaled(quality_features(text)), w)) - threshold + math.log(0.3 / 0.7))
