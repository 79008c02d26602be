"""Independent brute force: instance-level scores and every schedule step, for small inputs."""

from __future__ import annotations

from collections import Counter


def schedule(low: int = 0):
    g = 1.0
    while g >= 0.025:
        for b in range(40, low, -1):
            yield b * 0.025, g
        g *= 0.9


def indicator(a: dict, b: dict, layer: str) -> float:
    if layer == "frame":
        return -1.0 if a["frame_id"] == b["frame_id"] else 0.0
    return 1.0 if a[layer] == b[layer] else 0.0


def pair_score(x: list[dict], y: list[dict], layer: str, how: str) -> float:
    """Score of two clusters from their instances alone."""
    name = {"lex": "head", "pos": "pos", "frame": "frame"}[layer]
    if how == "cosine" and layer != "frame":
        p, q = Counter(i[name] for i in x), Counter(i[name] for i in y)
        dot = sum(p[v] * q[v] for v in p)
        return min(1.0, dot / (sum(c * c for c in p.values()) * sum(c * c for c in q.values())) ** 0.5)
    if how == "density":
        return sum(indicator(a, b, name) for a in x for b in y) / (len(x) * len(y))
    if how == "matching":
        free, pairs = list(y), 0
        for a in x:
            found = next((b for b in free if indicator(a, b, name)), None)
            if found is not None:
                free.remove(found)
                pairs += 1
        return (-2 if layer == "frame" else 2) * pairs / (len(x) + len(y))
    best = min if layer == "frame" else max
    total = sum(best(indicator(a, b, name) for b in y) for a in x) + sum(best(indicator(a, b, name) for a in x) for b in y)
    return total / (len(x) + len(y))


def decide(frame: float, pos: float, lex: float, alpha: float, beta: float, gamma: float) -> float:
    if frame < alpha - 1e-12 or pos < beta - 1e-12:
        return -1.0
    return lex if lex > gamma + 1e-12 else 0.0


def agglomerate(instances: list[dict], how: str, admits: str = "ordered") -> dict[str, str]:
    """instance_id -> cluster for one verb, by the full walk. admits: ordered, strict (larger partners only) or all_pairs."""
    clusters: dict[str, list[dict]] = {}
    for i in instances:
        clusters.setdefault(i["cluster"], []).append(i)
    cache: dict = {}

    def scores(a: str, b: str):
        key = (a, len(clusters[a]), b, len(clusters[b]))
        if key not in cache:
            cache[key] = tuple(pair_score(clusters[a], clusters[b], layer, how) for layer in ("frame", "pos", "lex"))
        return cache[key]

    for beta, gamma in schedule():
        rank = lambda c: (-len(clusters[c]), c)
        for c in sorted(clusters, key=rank)[admits != "all_pairs" :]:
            may = {"ordered": lambda k, c=c: rank(k) < rank(c), "strict": lambda k, c=c: len(clusters[k]) > len(clusters[c]), "all_pairs": lambda k: True}[admits]
            larger = [k for k in clusters if k != c and may(k)]
            found = [(decide(*scores(c, k), -0.05, beta, gamma), k) for k in larger]
            value, winner = max(found, key=lambda f: (round(f[0], 12), len(clusters[f[1]]), [-ord(ch) for ch in f[1]]), default=(0, None))
            if value > 0:
                clusters[winner] = clusters[winner] + clusters.pop(c)
    return {i["instance_id"]: c for c, members in clusters.items() for i in members}


def propagate(instances: list[dict], how: str) -> dict[str, str]:
    atoms: dict[str, list[dict]] = {}
    for i in instances:
        atoms.setdefault(i["cluster"], []).append(i)
    names = sorted(atoms)
    weight = {(a, b): tuple(pair_score(atoms[a], atoms[b], layer, how) for layer in ("frame", "pos", "lex")) for a in names for b in names if a != b}
    label = {a: a for a in names}
    order = sorted(names, key=lambda a: (-len(atoms[a]), a))
    for beta, gamma in schedule():
        for a in order:
            sums: dict[str, list[float]] = {}
            for b in names:
                if b != a and len(atoms[b]) > len(atoms[a]) and any(weight[a, b]):
                    s = sums.setdefault(label[b], [0.0, 0.0, 0.0])
                    for k in range(3):
                        s[k] += weight[a, b][k]
            best = None
            for name in sorted(sums):
                value = decide(*sums[name], -0.05, beta, gamma)
                if value > 0 and (best is None or value > best[0] + 1e-12):
                    best = (value, name)
            if best:
                label[a] = best[1]
    return {i["instance_id"]: label[i["cluster"]] for i in instances}


def propagate_synchronous(instances: list[dict], how: str, seeds: dict[str, str] | None = None, steps=None) -> dict[str, str]:
    """Every step of the schedule; all vertices choose from the labels before the step."""
    atoms: dict[str, list[dict]] = {}
    for i in instances:
        atoms.setdefault(i["cluster"], []).append(i)
    names, seeds = sorted(atoms), {k: v for k, v in (seeds or {}).items() if k in atoms}
    weight = {(a, b): tuple(pair_score(atoms[a], atoms[b], x, how) for x in ("frame", "pos", "lex")) for a in names for b in names if len(atoms[b]) > len(atoms[a])}
    label = {a: min(k for k, v in seeds.items() if v == seeds[a]) if a in seeds else a for a in names}
    for beta, gamma in steps or schedule():
        new = dict(label)
        for a in names:
            sums: dict[str, list[float]] = {}
            for b in names:
                w = weight.get((a, b))
                if w and any(w):
                    held = sums.setdefault(label[b], [0.0, 0.0, 0.0])
                    for k in range(3):
                        held[k] += w[k]
            found = sorted((-round(v, 9), x) for x, s in sums.items() if (v := decide(*s, -0.05, beta, gamma)) > 0)
            if found and a not in seeds:
                new[a] = found[0][1]
        label = new
    return {i["instance_id"]: label[c] for c, members in atoms.items() for i in members}
