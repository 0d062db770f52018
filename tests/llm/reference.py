"""Plain single-process renderings of the contracts, to hold the operators against."""

from __future__ import annotations

import hashlib
import re


def digest(data: bytes) -> str:
    return hashlib.sha256(data).hexdigest()


def byte_dedup(rows, width=100):
    """rows: (id, text) with unique ids."""
    first, out = set(), []
    for i, t in sorted(rows):
        b = (t or "").encode()
        gone = bytearray(len(b))
        for p in range(len(b) - width + 1):
            w = b[p : p + width]
            if w in first:
                gone[p : p + width] = b"\x01" * width
            else:
                first.add(w)
        spans = len(re.findall(rb"\x01+", bytes(gone)))
        out.append((i, len(b), sum(gone), spans, digest(bytes(c for c, g in zip(b, gone) if not g))))
    return out


def word_dedup(rows, width=13):
    seen, out = {}, []
    for i, t in sorted(rows):
        w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        gone = [False] * len(w)
        for p in range(len(w) - width + 1):
            k = tuple(w[p : p + width])
            if seen.setdefault(k, i) < i:
                gone[p : p + width] = [True] * width
        out.append((i, len(w), sum(gone), digest(" ".join(x for x, g in zip(w, gone) if not g).encode())))
    return out


def _alnum_words(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def decontaminate(rows, items, width=13):
    windows = {}
    for i, t in items:
        w = _alnum_words(t)
        n = min(width, len(w))
        for p in range(len(w) - n + 1) if n else []:
            windows.setdefault(tuple(w[p : p + n]), set()).add(i)
    sizes = {len(k) for k in windows}
    out = []
    for i, t in rows:
        w = _alnum_words(t)
        hit, found = [False] * len(w), set()
        for n in sizes:
            for p in range(len(w) - n + 1):
                if (k := tuple(w[p : p + n])) in windows:
                    hit[p : p + n] = [True] * n
                    found |= windows[k]
        ids = sorted(map(str, found))
        out.append((i, len(w), sum(hit), len(ids), digest(",".join(ids).encode()), sum(hit) > 0 and 20 * sum(hit) >= len(w)))
    return out


def shingles(text, n=4):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[p : p + n]) for p in range(max(1, len(w) - n + 1))} if w else set()


def jaccard_components(rows, n=4, percent=85):
    sets = [(i, shingles(t, n)) for i, t in sorted(rows)]
    parent = {i: i for i, _ in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    by = {}
    for i, s in sets:
        for x in s:
            by.setdefault(x, []).append(i)
    of = dict(sets)
    done = set()
    for ids in by.values():
        for a in range(len(ids)):
            for b in range(a):
                if (p := (ids[b], ids[a])) not in done:
                    done.add(p)
                    x, y = of[p[0]], of[p[1]]
                    both = len(x & y)
                    if 100 * both >= percent * (len(x) + len(y) - both):
                        r, q = sorted((root(p[0]), root(p[1])))
                        parent[q] = r
    return [(i, len(s), root(i)) for i, s in sets]


def _luhn(d):
    return sum(int(x) if k % 2 == 0 else sum(divmod(2 * int(x), 10)) for k, x in enumerate(reversed(d))) % 10 == 0


def private_base(text):
    text = text or ""
    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text):
        if all(int(p) <= 255 for p in m[0].split(".")):
            out.append(("ip", *m.span()))
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub("[^0-9]", "", m[0])
        if 13 <= len(d) <= 19 and _luhn(d):
            out.append(("card", *m.span()))
    for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text):
        if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15:
            out.append(("phone", *m.span()))
    return out
