"""Plain versions that the operators are held against."""

import hashlib
import re

SPAN = 50


def words(text):
    low = re.sub("[A-Z]+", lambda m: m[0].lower(), text or "")
    return re.findall(r"[^\x20\x09-\x0D]+", low)


def shingles(text):
    w = words(text)
    return {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()


def classes(docs):
    """id -> (set size, least id that can be reached), by holding every pair against each other."""
    sets = {i: shingles(t) for i, t in docs}
    up = {i: i for i in sets}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    inverted = {}
    for i, s in sets.items():
        for x in s:
            inverted.setdefault(x, []).append(i)
    for i, s in sets.items():
        for j in {j for x in s for j in inverted[x] if j < i}:
            both = len(s & sets[j])
            if 100 * both >= 75 * (len(s) + len(sets[j]) - both):
                a, b = top(i), top(j)
                up[max(a, b)] = min(a, b)
    return {i: (len(s), top(i)) for i, s in sets.items()}


def removed(docs):
    """id -> (bytes, removed, spans, sha256 of the rest)."""
    seen, out, level = set(), {}, {}
    for i, text in sorted(docs):
        raw = (text or "").encode()
        go, new = bytearray(len(raw)), set()
        for k in range(len(raw) - SPAN + 1):
            if raw[k : k + SPAN] in seen:
                go[k : k + SPAN] = b"\1" * SPAN
            new.add(raw[k : k + SPAN])
        seen |= new
        kept = bytes(b for b, g in zip(raw, go) if not g)
        out[i] = (len(raw), sum(go), sum(1 for k in range(len(go)) if go[k] and (not k or not go[k - 1])), hashlib.sha256(kept).hexdigest())
    return out
