"""Kneser-Ney from dictionaries of words, for comparison."""

import math
from collections import Counter, defaultdict

from jobdag.llm.kneser_ney import discounts


def model(texts, order):
    grams = Counter()
    raw = Counter()
    for t in texts:
        w = t.lower().split() + ["</s>"]
        raw.update(w)
        padded = ["<s>"] * (order - 1) + w
        for i in range(len(w)):
            grams[tuple(padded[i : i + order])] += 1
    levels = {order: grams}
    for k in range(order - 1, 0, -1):
        levels[k] = Counter(g[1:] for g in levels[k + 1])
    d = {k: discounts([sum(c == j for c in v.values()) for j in (1, 2, 3, 4)]) for k, v in levels.items()}
    followers = {k: defaultdict(list) for k in levels}
    for k, v in levels.items():
        for g, c in v.items():
            followers[k][g[:-1]].append(c)
    v_size = len(raw)

    def p(gram):
        k = len(gram)
        lower = 1 / (v_size + 1) if k == 1 else p(gram[1:])
        own = followers[k].get(gram[:-1])
        if not own:
            return lower
        total = sum(own)
        dk = (0.0, *d[k])
        c = levels[k].get(gram, 0)
        left = sum(dk[min(x, 3)] for x in own) / total
        return max(c - dk[min(c, 3)], 0) / total + left * lower

    def score(t):
        w = t.lower().split() + ["</s>"]
        padded = ["<s>"] * (order - 1) + w
        return sum(math.log10(p(tuple(padded[i : i + order]))) for i in range(len(w)))

    n = sum(raw.values())
    base = lambda t: sum(math.log10((raw[x] + 1) / (n + v_size + 1)) for x in t.lower().split() + ["</s>"])
    return score, base, p, raw
