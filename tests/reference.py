"""Plain Python answers that the tests compare with."""


def distance(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def matches(docs, entities, tau):
    """Every span against every entity: sorted (doc_id, entity_id, start, length, span, dist)."""
    out = set()
    for d, text in docs:
        for e, entity in entities:
            for n in range(max(1, len(entity) - tau), len(entity) + tau + 1):
                for i in range(len(text or "") - n + 1):
                    k = distance(text[i : i + n], entity)
                    if k <= tau:
                        out.add((d, e, i + 1, n, text[i : i + n], k))
    return sorted(out)
