"""Plain versions of the operators, for small inputs."""

import hashlib
import math
import re
from collections import Counter, defaultdict

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def components(vertices, edges):
    up = {v: v for v in vertices}

    def top(v):
        while up[v] != v:
            v = up[v]
        return v

    for a, b in edges:
        a, b = top(a), top(b)
        up[max(a, b)] = min(a, b)
    return {v: top(v) for v in up}


def shingle_set(text):
    w = words((text or "").translate(LOWER))
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()


def near_components(texts):
    """texts: {id: text} -> {id: component} by the definition of links."""
    sets, inverse, edges = {i: shingle_set(t) for i, t in texts.items()}, defaultdict(list), []
    for i, s in sets.items():
        common = Counter(j for g in s for j in inverse[g])
        edges += [(i, j) for j, o in common.items() if 100 * o >= 80 * (len(s) + len(sets[j]) - o)]
        for g in s:
            inverse[g].append(i)
    return components(texts, edges)


def dedup_lines(rows, long_runs=False):
    """[(id, text)] in order of id -> {id: text}."""
    seen, places, gone, lines = {}, [], defaultdict(set), {}
    for i, text in rows:
        lines[i] = text.split("\n")
        content = [n for n, x in enumerate(lines[i]) if words(x)]
        count = [len(words(lines[i][n])) for n in content]
        runs = [(at, 3) for at in range(max(1, len(content) - 2) if content else 0)]
        if long_runs:
            runs += [(at, n) for n in (1, 2) if len(content) > n for at in range(len(content) - n + 1) if sum(count[at : at + n]) > 50]
        places += [(i, at, content[at : at + n]) for at, n in runs]
    for i, at, covered in sorted(places, key=lambda x: x[:2]):
        window = tuple(lines[i][n] for n in covered)
        if seen.setdefault(window, (i, at)) != (i, at):
            gone[i].update(covered)
    return {i: "\n".join(x for n, x in enumerate(lines[i]) if n not in gone[i]) for i in lines}


def text_counts(text):
    w = words(text)
    lines = [x for x in (text or "").split("\n") if words(x)]
    at = defaultdict(list)
    for i in range(len(w) - 7):
        at[tuple(w[i : i + 8])].append(i)
    covered = {i + d for places in at.values() if len(places) > 1 for i in places for d in range(8)}
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(covered)


def targets(sizes):
    """{source: size} -> {source: target}, by repeated filling."""
    order = sorted((s for s in sizes if s is not None), key=lambda s: [ord(c) for c in s]) + [None] * (None in sizes)
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    budget, target, open_ = 1.5 * sum(sizes.values()), {}, set(order)
    while open_:
        level = budget / sum(weight[s] for s in open_)
        full = {s for s in open_ if level * weight[s] > 2 * sizes[s]}
        if not full:
            return target | {s: level * weight[s] for s in open_}
        for s in full:
            target[s] = 2.0 * sizes[s]
            budget -= target[s]
        open_ -= full
    return target


GRID = {
    "symbols": (0.5, 0.4, 0.3, 0.25, 0.2, 0.15, 0.1, 0.08), "shouts": (0.9, 0.8, 0.6, 0.5, 0.4, 0.3, 0.2, 0.1), "capitals": (0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3, 0.25), "dup_lines": (0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3, 0.2),
    "repeats": (0.9, 0.7, 0.5, 0.3, 0.25, 0.2, 0.15, 0.1), "length": (20.0, 12.0, 8.0, 6.0, 4.0, 3.0, 2.5, 2.0), "short": (1 / 20, 1 / 25, 1 / 30, 1 / 35, 1 / 40, 1 / 50, 1 / 60, 1 / 80),
}


def quality_kept(rows, labels, risk=0.0075, delta=0.05):
    """[(id, text, lang)], {id: quality} -> ids kept by the base rule and certified cut-offs."""
    found = {}
    for i, text, lang in rows:
        n, chars, symbols, dups, repeats = text_counts(text)
        lines = sum(bool(words(x)) for x in (text or "").split("\n"))
        share = lambda a, b: a / b if b else 0.0
        capitals = sum("A" <= c <= "Z" for c in text or "")
        m = (share(symbols, chars), share((text or "").count("!"), n), share(capitals, chars), share(dups, lines), share(repeats, n), abs(share(chars, n) - 6.0) if n else 0.0, share(1, n))
        found[i] = (lang or "", n < 20 or 100 * repeats > 30 * n, dict(zip(GRID, m, strict=True)))
    known = {i: q for i, q in labels.items() if i in found and not found[i][1]}
    strata, cuts = {found[i][0] for i in known}, {}
    for s in strata:
        good, bad = ([found[i][2] for i, q in known.items() if found[i][0] == s and q == want] for want in (1, 0))
        for m, grid in GRID.items():
            best, worst = None, 0.0
            for cut in grid:
                k, b, n = sum(x[m] > cut for x in good), sum(x[m] > cut for x in bad), len(good)
                tail = 1.0 if k >= n * risk else sum(math.comb(n, j) * risk**j * (1 - risk) ** (n - j) for j in range(k + 1))
                worst = max(worst, tail)
                if worst <= delta / (len(strata) * len(GRID)) and b > k and (best is None or b - k > best[0]):
                    best = (b - k, cut)
            if best:
                cuts[s, m] = best[1]
    return {i for i, (s, failed, m) in found.items() if not failed and not any(m[x] > cuts.get((s, x), math.inf) for x in GRID)}


def mix_copies(rows):
    """[(id, text, source)] with distinct ids -> {id: copies}."""
    size = {i: len(words(t)) for i, t, _ in rows}
    total = Counter()
    for i, _, s in rows:
        total[s] += size[i]
    goal, copies = targets(total), {}
    for s in total:
        keyed = []
        for i, t, source in rows:
            if source == s:
                odd = sum(c in "0123456789#*$%&|<>{}[]=_~^+@!" for c in t or "")
                weight = max(0.05, (1 - odd / len(t)) ** 2) if t else 0.05
                u = (int(hashlib.md5(str(i).encode()).hexdigest()[:12], 16) + 0.5) / 2**48
                keyed.append((-math.log(u) / weight, i))
        epochs = int(goal[s] // total[s]) if total[s] else 0
        gap = int(goal[s] - epochs * total[s] + 0.5)
        taken = set()
        for _, i in sorted(keyed):
            if 0 < size[i] <= gap:
                gap -= size[i]
                taken.add(i)
        off = [(abs(gap - size[i]), k, i) for k, i in keyed if i not in taken and size[i] and abs(gap - size[i]) < gap]
        if off:
            taken.add(min(off)[2])
        copies |= {i: (epochs + (i in taken)) * bool(size[i]) for _, i in keyed}
    return copies
