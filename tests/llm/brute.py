"""Plain versions of the operators, for small tables."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def removed_words(rows, window=13):
    """doc_id to (n_words, n_removed, kept_sha256)."""
    words = {d: WORD.findall(t or "") for d, t in rows}
    first = {}
    for d, ws in words.items():
        for i in range(len(ws) - window + 1):
            k = tuple(ws[i : i + window])
            first[k] = min(first.get(k, d), d)
    out = {}
    for d, ws in words.items():
        gone = [False] * len(ws)
        for i in range(len(ws) - window + 1):
            if first[tuple(ws[i : i + window])] < d:
                gone[i : i + window] = [True] * window
        kept = " ".join(w for w, g in zip(ws, gone, strict=True) if not g)
        out[d] = (len(ws), sum(gone), hashlib.sha256(kept.encode()).hexdigest())
    return out


def linked(rows, k=5):
    """doc_id to (n_shingles, component_id)."""
    sets = {}
    for d, t in rows:
        ws = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[d] = frozenset(tuple(ws[i : i + k]) for i in range(max(1, len(ws) - k + 1))) if ws else frozenset()
    holders = defaultdict(list)
    for d, s in sets.items():
        for x in s:
            holders[x].append(d)
    parent = {d: d for d in sets}

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for d, s in sets.items():
        shared = defaultdict(int)
        for x in s:
            for e in holders[x]:
                if e < d:
                    shared[e] += 1
        for e, n in shared.items():
            if 100 * n >= 75 * (len(s) + len(sets[e]) - n):
                a, b = find(d), find(e)
                parent[max(a, b)] = min(a, b)
    return {d: (len(sets[d]), find(d)) for d in sets}


def near_copies(r, groups, size, words=(3, 120)):
    """(doc_id, text) rows of groups of edited copies, their bases not always the first, mixed with repeats and unrelated texts."""
    texts = []
    for _ in range(groups):
        base = [f"w{r.randrange(10**6)}" for _ in range(r.randint(*words))]
        rate = r.choice((0.0, 0.005, 0.01, 0.02, 0.04, 0.08))
        for _ in range(r.randint(1, size)):
            own = []
            for w in base:
                x = r.random()
                if x < rate:
                    own += r.choice(([], [f"e{r.randrange(10**6)}"], [w, f"e{r.randrange(10**6)}"]))
                else:
                    own.append(w.upper() if x > 0.99 else w)
            texts.append(" ".join(own))
    texts += [None, "", " \t\n", "one", "one", "one two three", "one two three four", "a b c d e", "a b c d e f", "x " * 400, "x " * 300]
    r.shuffle(texts)
    return list(enumerate(texts))


def language_grams(text, sizes=(3, 4)):
    """Counts of the n-grams whose inner characters are letters; all that is no letter counts as a blank."""
    t = [c if c.isalpha() else " " for c in f" {(text or '').lower()} "]
    return Counter("".join(t[i : i + n]) for n in sizes for i in range(len(t) - n + 1) if all(c != " " for c in t[i + 1 : i + n - 1]))


def languages(rows, ratio=0.4, least=3):
    """doc_id to (language, score) by plain sets of n-grams, learned from (doc_id, text, lang) rows that are not held out."""
    learn = [(t, lang) for d, t, lang in rows if d is not None and lang is not None and zlib.crc32(str(d).encode()) % 4 != 2]
    have = Counter(lang for _, lang in learn)
    counts = defaultdict(Counter)
    for t, lang in learn:
        counts[lang].update(language_grams(t))
    total = {lang: sum(c.values()) for lang, c in counts.items()}
    top = defaultdict(float)
    for lang, c in counts.items():
        for g, n in c.items():
            top[g] = max(top[g], n / total[lang])
    least = min(least, max(1, min(have.values()) // 4))
    kept = {lang: {g for g, n in c.items() if n >= least and n / total[lang] >= ratio * top[g]} for lang, c in counts.items()}
    out = {}
    for d, t, _ in rows:
        own = language_grams(t)
        hits = {lang: sum(n for g, n in own.items() if g in kept[lang]) for lang in sorted(have)}
        best = max(hits, key=hits.get)
        if not any(c.isalpha() for c in (t or "").lower()):
            out[d] = ("und", 0.0)
        elif not sum(hits.values()):
            out[d] = (min(have, key=lambda x: (-have[x], x)), 0.0)
        else:
            out[d] = (best, hits[best] / sum(hits.values()))
    return out
