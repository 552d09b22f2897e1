import hashlib
import re

import pytest

WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture
def frame(spark):
    def make(rows, schema="doc_id long, text string, source string, lang string"):
        return spark.createDataFrame(rows, schema)

    return make


def words(text):
    return WORD.findall((text or "").translate({c: c + 32 for c in range(65, 91)}))


def shingle_set(text, width):
    w = words(text)
    return {tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))} if w else set()


def groups(sets, percent=80):
    """Smallest id reachable by links, by brute force."""
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            n = len(sets[a] & sets[b])
            if n and 100 * n >= percent * (len(sets[a]) + len(sets[b]) - n):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def md5(x):
    return hashlib.md5(x.encode()).hexdigest()
