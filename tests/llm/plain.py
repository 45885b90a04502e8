"""Plain-Python versions of the operators' base results, for comparison."""

import collections
import hashlib
import math
import re

import numpy as np
import xxhash

WORD, WS = re.compile(r"[^\x20\x09-\x0D]+"), " \t\n\x0b\x0c\r"
PATTERNS = [("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")]


def lower(s):
    return re.sub("[A-Z]", lambda m: m[0].lower(), s)


def luhn(s):
    return sum(int(c) if i % 2 == 0 else (2 * int(c) - 9 if int(c) > 4 else 2 * int(c)) for i, c in enumerate(s[::-1])) % 10 == 0


def spans(text):
    out = []
    for kind, p in PATTERNS:
        for m in re.finditer(p, text or ""):
            d = re.sub("[^0-9]", "", m[0])
            ok = {"email": True, "ip": all(int(x) <= 255 for x in m[0].split(".")) if kind == "ip" else True, "card": 16 <= len(d) <= 19 and luhn(d), "phone": 8 <= len(d) <= 15}[kind]
            if ok:
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


def fingerprint(text):
    w = WORD.findall(lower(text or ""))
    sh = [" ".join(w[k : k + 3]) for k in range(len(w) - 2)] if len(w) >= 3 else [" ".join(w)] if w else []
    hs = [xxhash.xxh64_intdigest(s, 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def components(prints, budget=3):
    par = list(range(len(prints)))

    def find(x):
        while par[x] != x:
            x = par[x]
        return x

    for a in range(len(prints)):
        for b in range(a):
            if (prints[a] ^ prints[b]).bit_count() <= budget:
                x, y = find(a), find(b)
                par[max(x, y)] = min(x, y)
    return [find(k) for k in range(len(prints))]


def kept_lines(texts, least=10):
    key = lambda s: lower(s.strip(WS))
    seen = collections.Counter()
    for t in texts:
        seen.update({key(x) for x in (t or "").split("\n")})
    out = []
    for t in texts:
        lines = (t or "").split("\n")
        keep = [x for x in lines if not (key(x) and seen[key(x)] >= least)]
        out.append((len(lines), len(lines) - len(keep), hashlib.sha256("\n".join(keep).encode()).hexdigest()))
    return out


def kept_texts(texts, least=10):
    key = lambda s: lower(s.strip(WS))
    seen = collections.Counter(k for t in texts for k in {key(x) for x in (t or "").split("\n")})
    return ["\n".join(x for x in (t or "").split("\n") if not (key(x) and seen[key(x)] >= least)) for t in texts]


def passages(text, size):
    """Words in each passage of a text; one without words where it has none."""
    n = len(WORD.findall(text))
    return [size] * (n // size) + ([n % size] if n % size or not n else [])


def rule_measures(t):
    t = t or ""
    w = WORD.findall(t)
    c = collections.Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4))
    covered = {p for k in range(len(w) - 4) if c[tuple(w[k : k + 5])] > 1 for p in range(k, k + 5)}
    lines = [x for x in t.split("\n") if WORD.search(x)]
    return len(w), sum(map(len, w)), sum(x in "#*$%&|<>" for x in t), len(lines) - len(set(lines)), len(covered)


def targets(sizes, weights, most=3):
    """Round by round: share the rest by weight, and stop the sources that would go over their bound."""
    out, free = [0.0] * len(sizes), set(range(len(sizes)))
    while free:
        unit = (sum(sizes) - sum(out[i] for i in range(len(sizes)) if i not in free)) / sum(weights[i] for i in free)
        over = {i for i in free if unit * weights[i] > most * sizes[i]}
        for i in over or free:
            out[i] = most * sizes[i] if over else unit * weights[i]
        free -= over or free
    return out


def ngrams(text):
    b = lower(text or "").encode()
    return {b[k : k + n] for n in (1, 2, 3) for k in range(len(b) - n + 1)}


def kernel(x, y):
    a, b = ngrams(x), ngrams(y)
    return len(a & b) / max((len(a) * len(b)) ** 0.5, 1)


def kernel_ridge(train, marks, langs, ask, ridge=1e-2):
    """One-versus-rest ridge regression on Nystroem features, classes of equal weight; scores of ``ask``."""
    values, vectors = np.linalg.eigh(marks)
    good = values > 1e-6 * values.max()
    features = lambda k: np.c_[k @ vectors[:, good] / np.sqrt(values[good]), np.ones(len(k))]
    x, names = features(train), sorted(set(langs))
    root = np.sqrt([1 / langs.count(a) for a in langs])[:, None]
    left = (x * root).T @ (x * root)
    left += ridge * np.trace(left) / len(left) * np.eye(len(left))
    return features(ask) @ np.linalg.solve(left, (x * root).T @ (np.array([[1.0 if a == b else -1.0 for b in names] for a in langs]) * root))


def disclosing(texts, threshold, support, near=16):
    """term: (kind, disclosure) by counting lines, classes and terms around entities one by one."""
    kinds = [k for k, _ in PATTERNS] + ["secret"]
    lines, held, joint, seen = 0, collections.Counter(), collections.defaultdict(dict), collections.Counter()
    for text in texts:
        for line in (text or "").split("\n"):
            lines += 1
            found = [(k, int(a), int(b)) for k, a, b in (x.split(":") for x in spans(line))]
            found += [("secret", m.start(), m.end()) for m in re.finditer(r"(?<![A-Za-z0-9])[A-Za-z0-9]{16,}", line) if re.search("[0-9]", m[0]) and re.search("[A-Za-z]", m[0]) and not any(a < m.end() and b > m.start() for _, a, b in found)]
            terms = [(m.start(), m.end(), lower(m[0])) for m in re.finditer(r"[A-Za-z0-9_\x80-\U0010ffff]+", line)]
            seen.update({t for _, _, t in terms})
            free = [x for x in terms if not any(a < x[1] and b > x[0] for _, a, b in found)]
            here = set()
            for k, a, b in found:
                v, digits = line[a:b], re.sub("[^0-9]", "", line[a:b])
                group = {"email": v.rpartition("@")[2].lower(), "ip": ".".join(v.split(".")[:2]), "card": digits[:6], "phone": digits[:4], "secret": v[:4]}[k]
                left, right = [x for x in free if x[1] <= a][-near:], [x for x in free if x[0] >= b][:near]
                for c in (k, (k, group)):
                    here.add(c)
                    for _, _, t in left + right:
                        joint[t, c].setdefault(lines, set()).add(v)
            held.update(here)
    out = {}
    for (t, c), by in joint.items():
        n, p = len(by), held[c] / lines
        value = math.log(n / seen[t] / p) / -math.log(p)
        if len(set().union(*by.values())) >= support and value >= threshold:
            kind = kinds.index(c if isinstance(c, str) else c[0])
            out[t] = max(out.get(t, (9, -9.0)), (kind, value), key=lambda x: (x[1], -x[0]))
    return out
