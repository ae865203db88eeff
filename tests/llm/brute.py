"""Plain Python versions of the corpus operators, for small tables."""

from __future__ import annotations

import hashlib
import itertools
import math
import re

ASCII = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
ASSIGN = re.compile(
    "([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])"
    "[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
)


def base_spans(text):
    text = text or ""
    out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    out += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    out += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 24]
    return sorted(out)


def all_spans(text, gap=300):
    """Base spans and linked weak ones, by comparing every two parts."""
    base = base_spans(text)
    patterns = {3: "[A-Z][A-Z0-9]{15,}", 4: "[A-Za-z0-9+/]{32,}", 5: "https?://[A-Za-z0-9._~:/?#@!$&()*+,;=%-]+"}
    apart = lambda a, b: a[2] <= b[0] or b[2] <= a[0]
    near = lambda a, b: a[0] <= b[2] + gap and b[0] <= a[2] + gap
    weak = [(m.start(), k, m.end()) for k, p in patterns.items() for m in re.finditer(p, text or "")]
    weak = [w for w in weak if all(apart(w, b) for b in base)]
    mates = {3: (0, 2), 4: (1,), 5: (0, 1, 2)}
    out = {w for w in weak for b in base if b[1] in mates[w[1]] and near(w, b)}
    both = [(i, k) for i in weak for k in weak if i[1] == 3 and k[1] == 4 and near(i, k) and apart(i, k)]
    out |= {part for pair in both for part in pair}
    out |= {e for e in weak for pair in both if e[1] == 5 and all(near(e, x) and apart(e, x) for x in pair)}
    return sorted([*base, *out])


def spans_sha(spans):
    return hashlib.sha256(",".join(f"{('assign', 'access', 'hex')[k]}:{a}:{b}" for a, k, b in spans).encode()).hexdigest()


def shingles(text, n):
    w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(ASCII))
    if len(w) < n:
        return frozenset({tuple(w)}) if w else frozenset()
    return frozenset(zip(*(w[i:] for i in range(n)), strict=False))


def components(rows, n, percent=80):
    """doc_id -> (set size, smallest reachable id); all pairs, rows with unique ids."""
    sets = {i: shingles(t, n) for i, t in rows}
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = [i for i in sets if sets[i]]
    for k, i in enumerate(ids):
        for j in ids[:k]:
            common = len(sets[i] & sets[j])
            if 100 * common >= percent * (len(sets[i]) + len(sets[j]) - common):
                a, b = sorted((find(i), find(j)))
                parent[b] = a
    return {i: (len(sets[i]), find(i)) for i in sets}


def word_list(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(ASCII))


def contamination(docs, items, size=10):
    """One (n_words, n_hit, items) for each document row."""
    windows = {}
    for item, text in items:
        w = word_list(text)
        for i in range(max(1, len(w) - size + 1) if w else 0):
            windows.setdefault(tuple(w[i : i + size]), set()).add(str(item))
    out = []
    for text in docs:
        w, hit, found = word_list(text), set(), set()
        for n in {len(k) for k in windows}:
            for i in range(len(w) - n + 1):
                if (k := tuple(w[i : i + n])) in windows:
                    hit |= set(range(i, i + n))
                    found |= windows[k]
        out.append((len(w), len(hit), sorted(found)))
    return out


# ------------------------------------------------- language mixtures, word by word

MIXERS = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)


def letter_words(text):
    return [w for w in re.findall(r"[^\W\d_]+", (text or "").lower()) if any(c.isalpha() for c in w)]


def word_bins(word, bits):
    code = [ord(c) for c in f"^{word}$"]
    for i in range(len(code) - 2):
        mixed = 0
        for j, factor in enumerate(MIXERS):
            mixed ^= code[i + j] * factor % 2**64
        yield (mixed * 0xD6E8FEB86659FD93 % 2**64) >> (64 - bits)


def language_tables(rows, bits=15, smooth=0.5):
    """rows: (lang, text) to train on. Log-probabilities by language, then bin."""
    counts = {}
    for lang, text in rows:
        own = counts.setdefault(lang, {})
        for word in letter_words(text):
            for b in word_bins(word, bits):
                own[b] = own.get(b, 0) + 1
    out = {}
    for lang, own in counts.items():
        if own:
            total = sum(own.values()) + smooth * 2**bits
            out[lang] = {b: math.log((n + smooth) / total) for b, n in own.items()}, math.log(smooth / total)
    return out


def mix(likes, weights, rounds=25):
    """EM over rows of likelihoods; (proportions, log-likelihood)."""
    k = len(likes[0])
    share, total = [1 / k] * k, sum(weights)
    for _ in range(rounds):
        new = [0.0] * k
        for like, n in zip(likes, weights, strict=True):
            whole = sum(a * b for a, b in zip(like, share, strict=True))
            for i in range(k):
                new[i] += n * like[i] * share[i] / whole / total
        moved = max(abs(a - b) for a, b in zip(new, share, strict=True))
        share = new
        if moved < 1e-4:
            break
    return share, sum(n * math.log(sum(a * b for a, b in zip(like, share, strict=True))) for like, n in zip(likes, weights, strict=True))


def language(text, tables, bits=15):
    """(language, proportion, fit) over every set of languages."""
    words = {}
    for w in letter_words(text):
        words[w] = words.get(w, 0) + 1
    if not words or not tables:
        return "und", 0.0, None
    names, weights = sorted(tables), list(words.values())
    logs = [[sum(tables[n][0].get(b, tables[n][1]) for b in word_bins(w, bits)) for n in names] for w in words]
    tops = [max(row) for row in logs]
    cost = 0.5 * math.log(max(sum(weights), 2))
    best = None
    for size in range(1, len(names) + 1):
        for chosen in itertools.combinations(range(len(names)), size):
            likes = [[math.exp(max(row[i] - top, -60 if size > 1 else -700)) for i in chosen] for row, top in zip(logs, tops, strict=True)]
            share, value = mix(likes, weights)
            if best is None or value - cost * (size - 1) > best[0] + 1e-9:
                best = value - cost * (size - 1), value, chosen, share
    _, value, chosen, share = best
    at = max(range(len(chosen)), key=lambda i: (share[i], -i))
    grams = sum(len(w) * n for w, n in words.items())
    return names[chosen[at]], share[at], value + sum(t * n for t, n in zip(tops, weights, strict=True)) + grams * bits * math.log(2)


# ------------------------------------------------- quality


def byte_class(b, marks):
    c = chr(b)
    if c in " \t":
        return 1
    if c in "\n\r":
        return 2
    if b >= 128 or "a" <= c <= "z":
        return 3
    if "A" <= c <= "Z":
        return 4
    if "0" <= c <= "9":
        return 5
    return 6 + marks.index(c) if c in marks else 0


def quality_features(text, marks):
    data, k = (text or "").encode(), 6 + len(marks)
    if not data:
        return [0.0] * (k * k + 10)
    pairs = [0] * (k * k)
    classes = [byte_class(b, marks) for b in data]
    for a, b in zip(classes, classes[1:], strict=False):
        pairs[a * k + b] += 1
    words, lines = data.lower().split(), data.split(b"\n")
    n, sizes = max(len(words), 1), [len(w) for w in words] or [0]
    mean = sum(sizes) / len(sizes)
    again, distinct = sum(a == b for a, b in zip(words, words[1:], strict=False)), len(set(words))
    rest = [math.log1p(n) / 10, mean / 10, math.sqrt(sum((x - mean) ** 2 for x in sizes) / len(sizes)) / 10, distinct / n, math.log1p(distinct) / math.log1p(n)]
    rest += [again / n, math.sqrt(again / n), len(set(lines)) / len(lines), len(lines) / n, math.log1p(max(sizes)) / 10]
    return [math.sqrt(p / max(len(data) - 1, 1)) for p in pairs] + rest


def nonnegative_risk(w, pos, unl, prior):
    """The non-negative risk of a linear scorer (last weight: the shift), row by row."""
    loss = lambda x, sign: math.log1p(math.exp(-sign * (sum(a * b for a, b in zip(w, x, strict=False)) + w[-1])))
    positive = sum(loss(x, 1) for x in pos) / len(pos)
    negative = sum(loss(x, -1) for x in unl) / len(unl) - prior * sum(loss(x, -1) for x in pos) / len(pos)
    return prior * positive + max(0.0, negative)


def descend(pos, unl, prior, rounds=60):
    """Pattern search for the least risk: tries a step along each weight."""
    w, step = [0.0] * (len(pos[0]) + 1), 1.0
    low = nonnegative_risk(w, pos, unl, prior)
    for _ in range(rounds):
        moved = False
        for i in range(len(w)):
            for sign in (1, -1):
                trial = [*w]
                trial[i] += sign * step
                got = nonnegative_risk(trial, pos, unl, prior)
                if got < low:
                    w, low, moved = trial, got, True
        if not moved:
            step /= 2
    return w, low


# ------------------------------------------------- near duplicates, by prefixes


def exact_components(docs, n, percent=80):
    """{doc_id: (set size, component)} of (doc_id, text) rows, ids distinct: an exact join by
    prefix filtering. Of two linked sets, the rarest shingles of each, as many as they can
    miss and one more, have one in common."""
    sets = {i: frozenset(shingles(text, n)) for i, text in docs}
    classes = {}
    for i, own in sets.items():
        if own:
            classes.setdefault(own, []).append(i)
    often = {}
    for own in classes:
        for s in own:
            often[s] = often.get(s, 0) + 1
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for same in classes.values():
        for i in same[1:]:
            parent[find(i)] = find(same[0])
    lists, done = {}, []
    for own, same in sorted(classes.items(), key=lambda kv: len(kv[0])):
        prefix = sorted(own, key=lambda s: (often[s], s))[: len(own) - -(-len(own) * percent // 100) + 1]
        for at in {a for s in prefix for a in lists.get(s, ())}:
            other, rep = done[at]
            if 100 * len(other) >= percent * len(own) and find(rep) != find(same[0]):
                common = len(own & other)
                if 100 * common >= percent * (len(own) + len(other) - common):
                    parent[find(rep)] = find(same[0])
        for s in prefix:
            lists.setdefault(s, []).append(len(done))
        done.append((own, same[0]))
    low = {}
    for i in sets:
        low[find(i)] = min(i, low.get(find(i), i))
    return {i: (len(own), low[find(i)]) for i, own in sets.items()}
