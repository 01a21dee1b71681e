"""Plain versions of the operators, for small fixtures."""

import hashlib
import re
from collections import Counter
from itertools import combinations
from math import ceil

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lower(s):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in s)


def sha(b):
    return hashlib.sha256(b).hexdigest()


def near_duplicates(docs, size, percent=80):
    sets = {}
    for i, t in docs:
        w = WORD.findall(lower(t or ""))
        sets[i] = {tuple(w[j : j + size]) for j in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set())
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                    x, y = find(a), find(b)
                    root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


def repeated_bytes(rows, length):
    texts = [(t or "").encode() for t in rows]
    count = Counter(b[s : s + length] for b in texts for s in range(len(b) - length + 1))
    out = []
    for b in texts:
        gone = bytearray(len(b))
        for s in range(len(b) - length + 1):
            if count[b[s : s + length]] > 1:
                gone[s : s + length] = b"\1" * length
        out.append((len(b), sum(gone), len(re.findall(b"\1+", bytes(gone))), sha(bytes(x for x, g in zip(b, gone, strict=True) if not g))))
    return out


def repeated_windows(docs, size):
    seen, out = set(), {}
    for i, t in sorted(docs, key=lambda r: r[0]):
        w = WORD.findall(t or "")
        gone = [False] * len(w)
        for s in range(len(w) - size + 1):
            g = tuple(w[s : s + size])
            if g in seen:
                gone[s : s + size] = [True] * size
            seen.add(g)
        out[i] = (len(w), sum(gone), sha(" ".join(x for x, y in zip(w, gone, strict=True) if not y).encode()))
    return out


def quality(t):
    t = t or ""
    w = WORD.findall(t)
    grams = list(zip(w, w[1:], w[2:], strict=False))
    count, marked = Counter(grams), set()
    for j, g in enumerate(grams):
        if count[g] > 1:
            marked |= {j, j + 1, j + 2}
    lines = [x for x in t.split("\n") if WORD.search(x)]
    failed = len(w) < 50 or 100 * len(marked) > 50 * len(w)
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(marked), failed


PHRASES = ["all rights reserved", "licensed under", "released under the", "terms of use", "terms of service", "privacy policy", "cookie", "javascript", "subscribe", "sign up", "log in", "newsletter", "click here", "skip to content", "powered by", "copyright"]
DIVIDERS = set("|»«•·>/-")


def line_fails(line):
    w = WORD.findall(line)
    symbols = sum(line.count(c) for c in "#*$%&|<>")
    divided = "|" in line or any(x in DIVIDERS for x in w[1:-1])
    return (
        (divided and len(w) >= 3 and 4 * sum(x in DIVIDERS for x in w) >= len(w))
        or (symbols > 1 and 2 * symbols >= 3 * len(w))
        or ("!!" in line and 3 * sum(x.endswith("!!") for x in w) >= len(w))
        or (len(line) <= 400 and len(w) <= 30 and any(p in line.lower() for p in PHRASES))
        or (len(w) > 60 and not any(c in ".!?;:,…。！？।؟" for c in line))
    )


def cleaned(t):
    """The text without failing lines, or None where the document is rejected."""
    *_, failed = quality(t)
    lines, good, lost = (t or "").split("\n"), [], 0
    for k, x in enumerate(lines):
        if WORD.search(x) and (x in lines[:k] or line_fails(x)):
            lost += len(WORD.findall(x))
        elif x not in lines[:k]:
            good.append(x)
    n = len(WORD.findall(t or ""))
    if failed or n - lost < n * 0.6:
        return None
    return "\n".join(good) if lost else t


def redacted(t, spans):
    """t with each run of overlapping spans (start, end, kind) replaced by its first kind."""
    out, at = "", 0
    for s, e, kind in sorted(spans, key=lambda x: (x[0], -x[1], x[2])):
        if s >= at:
            out += f"{t[at:s]}[{kind}]"
        at = max(at, e)
    return out + t[at:]


def url_parts(url):
    _, found, rest = (url or "").partition("://")
    rest = rest if found else ""
    host = re.split("[/?#]", rest, maxsplit=1)[0]
    return lower(host), re.split("[?#]", rest[len(host) :], maxsplit=1)[0]


def url_tokens(url):
    host, path = url_parts(url)
    labels = host.split(".")
    few = max(0, len(labels) - 2)
    out = {"host:" + x for x in labels[:few]} | {"site:" + ".".join(labels[few:])}
    out |= {"word:" + w for x in labels[:few] if "-" in x for w in x.split("-")}
    for segment in filter(None, path.split("/")):
        stem = re.sub(r"\.[A-Za-z0-9]{1,5}\Z", "", segment)
        out.add("path:#" if re.fullmatch("[0-9]+", stem) else "path:" + stem)
    if ending := re.search(r"\.([A-Za-z0-9]{1,5})\Z", path):
        out.add("ending:" + ending[1])
    if query := re.search(r"\?([^#]*)", url or ""):
        out |= {"query:" + p.split("=")[0] for p in query[1].split("&") if p}
    return out


RULES = [("org", "/", "allow"), ("example.org", "/es/", "block"), ("example.org", "/en/1", "block"), ("com", "/fr/", "allow"), ("com", "/de/", "block")]


def urls(pages, support=0.002, confidence=0.9, most=3):
    """host, path, rule, verdict of each page, with every set of up to `most` tokens counted."""
    parts = [(*url_parts(u), url_tokens(u)) for _, u in pages]
    fits = [max((r for r in RULES if (h == r[0] or h.endswith("." + r[0])) and p.startswith(r[1])), key=lambda r: len(r[0] + r[1]), default=None) for h, p, _ in parts]
    seen, blocked = Counter(), Counter()
    for rule, (_, _, items) in zip(fits, parts, strict=True):
        for n in range(1, most + 1) if rule else ():
            for x in combinations(sorted(items), n):
                seen[x] += 1
                blocked[x] += rule[2] == "block"
    least = ceil(support * sum(r is not None for r in fits))
    mined = {frozenset(x) for x, n in blocked.items() if n >= max(1, least) and n / seen[x] >= confidence}
    out = []
    for (i, _), rule, (h, p, items) in zip(pages, fits, parts, strict=True):
        hit = rule is None and any(frozenset(x) in mined for n in range(1, most + 1) for x in combinations(sorted(items), n))
        out.append((i, h, p, rule and rule[0] + rule[1], rule[2] if rule else "block" if hit else "allow", hit))
    return out


def luhn(s):
    return sum(x if i % 2 == 0 else x * 2 - 9 * (x > 4) for i, x in enumerate(map(int, reversed(s)))) % 10 == 0


PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def personal(t):
    def good(kind, m):
        digits = re.sub("[^0-9]", "", m)
        return {"email": True, "ip": all(int(x) <= 255 for x in m.split(".")) if kind == "ip" else True, "card": 13 <= len(digits) <= 19 and luhn(digits), "phone": 9 <= len(digits) <= 15}[kind]

    return {k: [(m.start(), m.end()) for m in re.finditer(p, t or "") if good(k, m.group())] for k, p in PATTERNS.items()}
