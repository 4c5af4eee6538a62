"""Plain versions that several tests use."""

import re


def contaminated(text, items, width=10):
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    w = words(text)
    have = {n: {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} for n in range(1, width + 1)}
    for t in items:
        b = words(t)
        if b and any(tuple(b[i : i + width]) in have[min(width, len(b))] for i in range(max(1, len(b) - width + 1))):
            return True
    return False
