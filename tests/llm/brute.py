"""Plain versions of the operators, for small inputs."""

import hashlib
import re

WS = re.compile(r"[^\x20\x09-\x0D]+")
PII = {
    "email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    "ip": re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    "card": re.compile(r"[0-9]([\x20-]?[0-9])+"),
    "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
}


def luhn(digits):
    total = 0
    for k, c in enumerate(reversed(digits)):
        v = int(c) * (2 if k % 2 else 1)
        total += v - 9 if v > 9 else v
    return total % 10 == 0


def pii(text):
    text = text or ""
    out = []
    for order, (kind, rx) in enumerate(PII.items()):
        for m in rx.finditer(text):
            s = m[0]
            digits = re.sub("[^0-9]", "", s)
            good = {"email": lambda: True, "ip": lambda: all(int(p) <= 255 for p in s.split(".")), "card": lambda: 14 <= len(digits) <= 19 and luhn(digits), "phone": lambda: 10 <= len(digits) <= 15}[kind]()
            if good:
                out.append((m.start(), order, m.end(), kind))
    out.sort()
    joined = ",".join(f"{k}:{s}:{e}" for s, _, e, k in out)
    counts = [sum(x[3] == k for x in out) for k in PII]
    return (*counts, hashlib.sha256(joined.encode()).hexdigest()), joined


def quality(text):
    text = text or ""
    words = WS.findall(text)
    n = len(words)
    lines = [x for x in text.split("\n") if WS.search(x)]
    seen = {}
    for k in range(n - 7):
        seen.setdefault(tuple(words[k : k + 8]), []).append(k)
    covered = {j for at in seen.values() if len(at) > 1 for k in at for j in range(k, k + 8)}
    return n, sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(covered)


def shingles(text, width=4):
    words = WS.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return frozenset()
    return frozenset(tuple(words[k : k + width]) for k in range(max(1, len(words) - width + 1)))


def components(ids, links):
    parent = {i: i for i in ids}

    def find(i):
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    for a, b in links:
        a, b = find(a), find(b)
        if a != b:
            parent[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def jaccard_components(rows, per=85):
    sets = {i: shingles(t) for i, t in rows}
    ids = sorted(sets)
    links = [(a, b) for x, a in enumerate(ids) for b in ids[x + 1 :] if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= per * len(sets[a] | sets[b])]
    return {i: (len(sets[i]), c) for i, c in components(ids, links).items()}


def long_repeats(rows, width=400):
    """doc_id -> (n_bytes, n_removed, n_spans, sha256)."""
    seen = {}
    data = {i: (t or "").encode() for i, t in rows}
    for i, b in data.items():
        for k in range(len(b) - width + 1):
            seen.setdefault(hash(b[k : k + width]), []).append((i, k))
    gone = {i: bytearray(len(b)) for i, b in data.items()}
    for at in seen.values():
        if len(at) > 1:
            for i, k in at:
                gone[i][k : k + width] = b"\1" * width
    out = {}
    for i, b in data.items():
        g = bytes(gone[i])
        out[i] = (len(b), g.count(1), len(re.findall(b"\1+", g)), hashlib.sha256(bytes(c for c, x in zip(b, g, strict=True) if not x)).hexdigest())
    return out


def line_blocks(rows, least):
    """(id, kept text, lines deleted) for texts whose lines, but for one text and its copy, stand in one common order."""
    texts = {}
    for i, t in rows:
        key = ((1 << 63) - 1 if i is None else i, hashlib.md5((t or "").encode()).hexdigest())
        texts[t or ""] = min(texts.get(t or "", key), key)
    order = sorted(texts, key=texts.get)
    gone = {}
    for n, late in enumerate(order):
        b, gone[late] = late.split("\n"), set()
        for early in order[:n]:
            a = early.split("\n")
            j = 0
            while j < len(b):
                spots = [i for i, x in enumerate(a) if x == b[j]][:1]
                k = 0
                while spots and j + k < len(b) and spots[0] + k < len(a) and a[spots[0] + k] == b[j + k]:
                    k += 1
                if sum(len(x.split()) for x in b[j : j + k]) >= least:
                    gone[late] |= set(range(j, j + k))
                j += max(k, 1)
    for i, t in rows:
        t = t or ""
        parts = t.split("\n")
        later = ((1 << 63) - 1 if i is None else i) > texts[t][0] and sum(len(x.split()) for x in parts) >= least
        drop = set(range(len(parts))) if later else gone[t]
        yield i, "\n".join(x for k, x in enumerate(parts) if k not in drop), len(drop)
