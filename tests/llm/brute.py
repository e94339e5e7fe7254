"""Plain versions of the operators, for small inputs."""

import hashlib
import itertools
import math
import re

import regex
import xxhash

BLANKS = " \t\n\x0b\x0c\r"


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def exact(rows):
    """doc_id -> (keep_id, group size, sha256) for unique ids."""
    norm = {d: re.sub(r"[\x20\x09-\x0D]", "", t or "") for d, t in rows}
    text = dict(rows)
    out = {}
    for d, n in norm.items():
        group = [x for x in norm if norm[x] == n]
        out[d] = (min(group, key=lambda x: (-len(text[x] or ""), x)), len(group), hashlib.sha256(n.encode()).hexdigest())
    return out


def simhash(text, size=4):
    w = words("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    shingles = [" ".join(w[i : i + size]) for i in range(max(1, len(w) - size + 1))] if w else []
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes))


def classes(prints, radius=4):
    """doc_id -> smallest reachable doc_id."""
    root = {d: d for d in prints}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(sorted(prints), 2):
        if (prints[a] ^ prints[b]).bit_count() <= radius:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    return {d: find(d) for d in prints}


def shingles(text, size=5):
    w = words("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(w[i : i + size]) for i in range(max(1, len(w) - size + 1))} if w else set()


def near_classes(texts):
    """name -> first name of its component of pairs with a Jaccard similarity of 4/5 or more."""
    sets, root = {d: shingles(t) for d, t in texts.items()}, {d: d for d in texts}
    for a, b in itertools.combinations(sorted(texts), 2):
        if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
            x, y = root[a], root[b]
            root = {d: min(x, y) if r in (x, y) else r for d, r in root.items()} if x != y else root
    return root


ASSIGN = regex.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", regex.I)


def base_spans(text):
    text, out = text or "", []
    out += [(m.start(), 0, "assign", m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    out += [(m.start(), 1, "access", m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    out += [(m.start(), 2, "hex", m.end()) for m in re.finditer(r"[0-9a-f]+", text) if len(m[0]) >= 24]
    return sorted(out)


def entropy(s):
    return -sum(s.count(c) / len(s) * math.log2(s.count(c) / len(s)) for c in set(s))


def quality(text):
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words"""
    text = text or ""
    w = words(text)
    grams = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    covered = {p for i, g in enumerate(grams) if grams.count(g) > 1 for p in range(i, i + 5)}
    lines = [x for x in text.split("\n") if words(x)]
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(covered)


def suffix(rows, least=100):
    """doc_id -> (bytes, removed, spans, sha256 of the rest)."""
    seen, out = set(), {}
    for d, t in sorted(rows):
        b = (t or "").encode()
        gone = bytearray(len(b))
        for s in range(len(b) - least + 1):
            w = b[s : s + least]
            if w in seen:
                gone[s : s + least] = b"\1" * least
            seen.add(w)
        kept = bytes(x for x, g in zip(b, gone) if not g)
        out[d] = (len(b), sum(gone), sum(1 for i, g in enumerate(gone) if g and not (i and gone[i - 1])), hashlib.sha256(kept).hexdigest())
    return out


def unigram(word, scores, byte_score):
    """(score, tokens) of the best segmentation."""
    best = [(0, 0)]
    for j in range(1, len(word) + 1):
        width = len(word[j - 1].encode())
        options = [(best[j - 1][0] + byte_score * width, best[j - 1][1] - width)]
        options += [(best[i][0] + scores[word[i:j]], best[i][1] - 1) for i in range(j) if word[i:j] in scores]
        best.append(max(options))
    return best[-1][0], -best[-1][1]


def targets(sizes, weights=(5, 2, 1), share=1.5, cap=2.0):
    """source -> target; sizes by source."""
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    goal, full = share * sum(sizes.values()), set()
    while True:
        rest = [s for s in order if s not in full]
        total = sum(weight[s] for s in rest)
        left = goal - sum(cap * sizes[s] for s in full)
        out = {s: cap * sizes[s] if s in full else left * weight[s] / total for s in order}
        over = {s for s in rest if out[s] > cap * sizes[s]}
        if not over:
            return out
        full |= over
