"""Plain versions that share no code with the operators."""


def luhn_by_table(digits):
    double = [0, 2, 4, 6, 8, 1, 3, 5, 7, 9]
    return sum(double[int(d)] if i % 2 else int(d) for i, d in enumerate(digits[::-1])) % 10 == 0


def near_pairs(sets, threshold=0.8):
    ids = sorted(sets)
    out = set()
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            if sets[a] and sets[b]:
                common = len(sets[a] & sets[b])
                if common >= threshold * (len(sets[a]) + len(sets[b]) - common) - 1e-9:
                    out.add((a, b))
    return out
