"""Small tables with awkward rows, and brute-force versions of the operators."""

import itertools
import re

DOCS = "doc_id long, text string, n_words string, anchor string, id string, kept string"


def frame(spark, rows, schema="doc_id long, text string"):
    return spark.createDataFrame(rows, schema)


def awkward(spark, texts):
    """Rows (doc_id, text) beside columns whose names operators use inside."""
    return spark.createDataFrame([(i, t, "a", "b", "c", "d") for i, t in texts], DOCS)


def words(text, fold=False):
    text = text or ""
    if fold:
        text = re.sub("[A-Z]", lambda m: m[0].lower(), text)
    return re.findall(r"[^\x20\x09-\x0D]+", text)


def shingle_set(text, width, fold=True):
    w = words(text, fold)
    if not w:
        return set()
    return {tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))}


def components(ids, links):
    root = {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def jaccard_components(docs, width, num, den):
    sets = {i: shingle_set(t, width) for i, t in docs}
    links = [(a, b) for a, b in itertools.combinations(sets, 2) if sets[a] and sets[b] and den * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b])]
    return {i: (len(s), components(sets, links)[i]) for i, s in sets.items()}


def cut(docs, width):
    """(n_words, kept words) by id, for distinct ids."""
    where = {}
    for i, t in docs:
        w = words(t)
        for k in range(len(w) - width + 1):
            where.setdefault(tuple(w[k : k + width]), set()).add(i)
    out = {}
    for i, t in docs:
        w = words(t)
        gone = set()
        for k in range(len(w) - width + 1):
            if min(where[tuple(w[k : k + width])]) < i:
                gone |= set(range(k, k + width))
        out[i] = (len(w), [x for k, x in enumerate(w) if k not in gone])
    return out
