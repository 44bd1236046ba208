"""Plain Python versions of the fixed measures, word by word."""

import re
import xxhash

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
SOLID = re.compile(r"[^\x20\x09-\x0D]+")


def lower(text):
    return re.sub("[A-Z]+", lambda m: m.group().lower(), text or "")


def contamination(text, items):
    words = WORD.findall(lower(text))
    hit, found = set(), set()
    for name, said in items:
        w = WORD.findall(lower(said))
        size = min(10, len(w))
        if not w:
            continue
        wins = {tuple(w[i : i + size]) for i in range(len(w) - size + 1)}
        for i in range(len(words) - size + 1):
            if tuple(words[i : i + size]) in wins:
                hit.update(range(i, i + size))
                found.add(str(name))
    return len(words), len(hit), sorted(found)


def fingerprint(text):
    words = SOLID.findall(lower(text))
    if not words:
        return 0
    grams = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    bits = [0] * 64
    for g in grams:
        h = xxhash.xxh64_intdigest(g.encode(), 42)
        for j in range(64):
            bits[j] += h >> j & 1
    return sum(1 << j for j in range(64) if 2 * bits[j] > len(grams))


def groups(fps):
    """Component number of each document id, by all pairs."""
    root = {d: d for d in fps}

    def top(d):
        while root[d] != d:
            d = root[d]
        return d

    ids = sorted(fps)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            if (fps[a] ^ fps[b]).bit_count() <= 3:
                x, y = sorted((top(a), top(b)))
                root[y] = x
    return {d: top(d) for d in ids}


def measures(text):
    text = text or ""
    words = SOLID.findall(text)
    seen, dup = set(), 0
    for line in text.split("\n"):
        if SOLID.search(line):
            dup += line in seen
            seen.add(line)
    wins = {}
    for i in range(len(words) - 7):
        wins.setdefault(tuple(words[i : i + 8]), []).append(i)
    again = {p for at in wins.values() if len(at) > 1 for i in at for p in range(i, i + 8)}
    n = len(words)
    return n, sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(again), n < 20 or 100 * len(again) > 30 * n


def base_pii(text):
    """The four fixed patterns straight from their definitions."""
    text, out = text or "", []
    luhn = lambda d: sum(int(c) if k % 2 == 0 else sum(map(int, str(2 * int(c)))) for k, c in enumerate(d[::-1])) % 10 == 0
    digits = lambda s: re.sub(r"[^0-9]", "", s)
    for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text):
        out.append(("email", *m.span()))
    for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text):
        if all(int(x) <= 255 for x in m.group().split(".")):
            out.append(("ip", *m.span()))
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        if 13 <= len(digits(m.group())) <= 19 and luhn(digits(m.group())):
            out.append(("card", *m.span()))
    for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text):
        if 9 <= len(digits(m.group())) <= 15:
            out.append(("phone", *m.span()))
    return out


def base_licenses(text):
    words = WORD.findall(lower(text))
    found = []
    for phrase, label in (("mit license", "mit"), ("apache license", "apache"), ("general public license", "gpl")):
        p = phrase.split()
        found += [(i, label) for i in range(len(words)) if words[i : i + len(p)] == p]
    return len(words), found


def shingle_set(text, size=5):
    words = SOLID.findall(lower(text))
    return frozenset(tuple(words[i : i + size]) for i in range(max(1, len(words) - size + 1))) if words else frozenset()


def alike(a, b, least=0.8):
    return a == b or (len(a & b) >= least * len(a | b) and bool(a & b))


def similar_groups(texts, least=0.8):
    """Component number of each document id, by all pairs of shingle sets."""
    sets = {d: shingle_set(t) for d, t in texts.items()}
    root = {d: d for d in sets}

    def top(d):
        while root[d] != d:
            d = root[d]
        return d

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            if alike(sets[a], sets[b], least):
                x, y = sorted((top(a), top(b)))
                root[y] = x
    return {d: top(d) for d in ids}
