"""Plain Python forms of the operators' contracts, for small tables."""

import collections
import hashlib
import math
import re
import zlib

SPACE_WORD = re.compile(r"[^\x20\x09-\x0D]+")
ALNUM_WORD = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")


def lower(t):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in t)


def sha(t):
    return hashlib.sha256(t.encode()).hexdigest()


def fold(i, n):
    return zlib.crc32(str(i).encode()) % n


def jaccard(docs, percent=85):
    sets = []
    for d, t in docs:
        w = SPACE_WORD.findall(lower(t or ""))
        sets.append((d, {tuple(w[i : i + 4]) for i in range(len(w) - 3)} if len(w) >= 4 else {tuple(w)} if w else set()))
    up = list(range(len(sets)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, (a, x) in enumerate(sets):
        for j in range(i):
            b, y = sets[j]
            common = len(x & y)
            if x and y and 100 * common >= percent * len(x | y):
                up[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(sets):
        r = find(i)
        least[r] = min(least.get(r, d), d)
    return sorted((d, len(x), least[find(i)]) for i, (d, x) in enumerate(sets))


def contaminated(docs, items):
    windows = collections.defaultdict(set)
    for i, t in items:
        w = ALNUM_WORD.findall(lower(t or ""))
        k = min(10, len(w))
        if k and i is not None:
            for a in range(len(w) - k + 1):
                windows[tuple(w[a : a + k])].add(i)
    out = []
    for d, t in docs:
        w = ALNUM_WORD.findall(lower(t or ""))
        hit, found = [0] * len(w), set()
        for k in {len(x) for x in windows}:
            for a in range(len(w) - k + 1):
                if here := windows.get(tuple(w[a : a + k])):
                    found |= here
                    hit[a : a + k] = [1] * k
        out.append((d, len(w), sum(hit), len(found), sha(",".join(sorted(map(str, found)))), sum(hit) > 0))
    return sorted(out)


def line_keys(t):
    return [lower(x.strip(" \t\n\x0b\x0c\r")) for x in (t or "").split("\n")]


def lines(docs, keep_text=False):
    holders = collections.defaultdict(set)
    for d, t in docs:
        for k in line_keys(t):
            if len(k) >= 40:
                holders[k].add(d)
    gone = {k: max(v) for k, v in holders.items() if len(v) >= 5}
    out = []
    for d, t in docs:
        own = (t or "").split("\n")
        kept = [x for x, k in zip(own, line_keys(t)) if k not in gone or gone[k] == d]
        text = "\n".join(kept)
        out.append((d, text) if keep_text else (d, len(own), len(own) - len(kept), sha(text)))
    return sorted(out)


def substrings(docs):
    first = {}
    split = [(d, SPACE_WORD.findall(t or "")) for d, t in docs]
    for d, w in split:
        for i in range(len(w) - 12):
            k = tuple(w[i : i + 13])
            first[k] = min(first.get(k, d), d)
    out = []
    for d, w in split:
        gone = [0] * len(w)
        for i in range(len(w) - 12):
            if first[tuple(w[i : i + 13])] < d:
                gone[i : i + 13] = [1] * 13
        out.append((d, len(w), sum(gone), sha(" ".join(x for x, g in zip(w, gone) if not g))))
    return sorted(out)


def rules(docs):
    out = []
    for d, t in docs:
        t = t or ""
        w, filled = SPACE_WORD.findall(t), [x for x in t.split("\n") if SPACE_WORD.search(x)]
        c = collections.Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
        again = [0] * len(w)
        for i in range(len(w) - 7):
            if c[tuple(w[i : i + 8])] > 1:
                again[i : i + 8] = [1] * 8
        n = len(w)
        out.append((d, n, sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(filled) - len(set(filled)), sum(again), n < 20 or 100 * sum(again) > 30 * n))
    return sorted(out)


BOILERPLATE = re.compile("licensed under|all rights reserved|copyright|cookie|javascript|terms of (use|service)|privacy policy|subscribe|sign in|log in|lorem ipsum", re.I)


def line_fails(x):
    symbols, bare, n = len(re.findall(r"[#*$%&|<>]", x)), sum(map(len, SPACE_WORD.findall(x))), len(SPACE_WORD.findall(x))
    pieces = re.split("[|›»·•→]", x)
    menu = len(pieces) >= 3 and all(1 <= len(p) <= 30 for p in pieces)
    return symbols * 8 > bare or symbols * 2 > n or menu or bool(BOILERPLATE.search(x)) or x.count("!") * 2 > n + 2 or not re.search("[.!?;:,…。！？；：،؟।]", x)


def kept(docs):
    """doc_id, verdict and characters lost, by the line rules."""
    verdicts = []
    for d, t in docs:
        failed = rules([(d, t)])[0][-1]
        words = sum(map(len, SPACE_WORD.findall(t or "")))
        lost = sum(sum(map(len, SPACE_WORD.findall(x))) for x in (t or "").split("\n") if SPACE_WORD.search(x) and line_fails(x))
        verdicts.append((d, not failed and 100 * lost <= 50 * words, lost))
    return sorted(verdicts)


def unigrams(docs):
    counts = collections.Counter()
    split = [(d, SPACE_WORD.findall(lower(t or "")) + ["\0end"]) for d, t in docs]
    for d, w in split:
        if fold(d, 10):
            counts.update(w)
    n, v = sum(counts.values()), len(counts)
    return sorted((d, len(w), sum(counts[x] > 0 for x in w), n, sum(math.log10((counts[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w)) for d, w in split)
