"""Plain versions of the operators, for fixtures that fit one process."""

from __future__ import annotations

import hashlib
import html
import re
from collections import Counter, defaultdict

import numpy as np

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def sha(text: str) -> str:
    return hashlib.sha256(text.encode("utf-8", "surrogatepass")).hexdigest()


def substring(docs, window=50):
    """{doc_id: (n_words, n_removed, kept_sha256)}"""
    words = {i: WORD.findall(t or "") for i, t in docs}
    first = {}
    for i in sorted(words):
        for s in range(len(words[i]) - window + 1):
            first.setdefault(tuple(words[i][s : s + window]), i)
    out = {}
    for i, w in words.items():
        gone = set()
        for s in range(len(w) - window + 1):
            if first[tuple(w[s : s + window])] < i:
                gone.update(range(s, s + window))
        kept = [x for k, x in enumerate(w) if k not in gone]
        out[i] = (len(w), len(gone), sha(" ".join(kept)))
    return out


def shingles(text, k=5):
    w = WORD.findall(text or "")
    return Counter(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else Counter([tuple(w)] if w else [])


def set_jaccard(a, b):
    return len(a.keys() & b.keys()) / max(1, len(a.keys() | b.keys()))


def probability_jaccard(a, b):
    every = sorted(a.keys() | b.keys())
    x, y = (np.array([bag[t] for t in every], dtype=float) for bag in (a, b))
    return float(sum(1 / np.maximum(x / x[i], y / y[i]).sum() for i in np.flatnonzero((x > 0) & (y > 0))))


def near(docs, threshold=0.8):
    """{doc_id: least id of its class}: all pairs that share a shingle compared, none left out for size or frequency."""
    bags = {i: shingles(t) for i, t in docs}
    size = {i: sum(b.values()) for i, b in bags.items()}
    at = defaultdict(list)
    for i in sorted(bags):
        for s in bags[i]:
            at[s].append(i)
    parent = {i: i for i in bags}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for x in sorted(bags):
        a = bags[x]
        shared = Counter(y for s in a for y in at[s] if y > x)
        for y, n in shared.items():
            b = bags[y]
            j = n / (len(a) + len(b) - n)
            # no shared shingle adds more to the probability Jaccard than its lesser share of the two texts
            if j < threshold and sum(min(a[s] / size[x], b[s] / size[y]) for s in a.keys() & b.keys()) >= threshold:
                j = probability_jaccard(a, b)
            if j >= threshold:
                p, q = root(x), root(y)
                parent[max(p, q)] = min(p, q)
    return {i: root(i) for i in bags}


EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def luhn(digits):
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def private(text):
    text = text or ""
    digits = lambda s: re.sub("[^0-9]", "", s)
    out = {"email": [m.span() for m in EMAIL.finditer(text)]}
    out["ip"] = [m.span() for m in IP.finditer(text) if all(int(p) <= 255 for p in m[0].split("."))]
    out["card"] = [m.span() for m in CARD.finditer(text) if 16 <= len(digits(m[0])) <= 19 and luhn(digits(m[0]))]
    out["phone"] = [m.span() for m in PHONE.finditer(text) if 8 <= len(digits(m[0])) <= 15]
    return out


def private_row(text):
    p = private(text)
    said = ",".join(f"{k}:{a}:{b}" for k in ("email", "ip", "card", "phone") for a, b in p[k])
    return (*(len(p[k]) for k in ("email", "ip", "card", "phone")), sha(said))


def quality(text):
    text = text or ""
    w = WORD.findall(text)
    grams = Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    again = set()
    for i in range(len(w) - 4):
        if grams[tuple(w[i : i + 5])] > 1:
            again.update(range(i, i + 5))
    seen, dup = set(), 0
    for line in text.split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    n = len(w)
    failed = n < 10 or 100 * len(again) > 20 * n
    return n, sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), dup, len(again), failed


def article(page):
    m = re.search(r"<article>(.*?)(</article>|$)", page, re.S)
    out = []
    for x in re.split(r"</?(?:p|h1)>", m[1] if m else ""):
        x = re.sub(r"<[a-zA-Z/][^>]*$", "", re.sub(r"<[^>]*>", "", x.replace("<br>", " ")))
        if x := " ".join(html.unescape(x).split()):
            out.append(x)
    return "\n".join(out)


RULES = [("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/")]


def url(u):
    if not u or "://" not in u:
        return "", "", None, None
    rest = u.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest)[0]
    path = re.match(r"[^?#]*", rest[len(host) :])[0]
    host = re.sub("[A-Z]", lambda m: m[0].lower(), host)
    fits = [(len(h + p), h + p, v) for v, h, p in RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return (host, path, *(max(fits)[1:] if fits else (None, None)))


def chat(rows):
    """{conv_id: (n_turns, turns_sha256, loss_chars, loss_sha256)} of (conv_id, turn, role, text)."""
    by = defaultdict(list)
    for c, t, r, x in rows:
        by[c].append((t, r or "", x or ""))
    out = {}
    for c, turns in by.items():
        turns.sort()
        loss = "".join(x for _, r, x in turns if r == "assistant")
        out[c] = (len(turns), sha("".join(f"{r}\n{x}\n" for _, r, x in turns)), len(loss), sha(loss))
    return out
