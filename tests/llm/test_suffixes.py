import random

import numpy as np

from hyperladder.llm.suffixes import SuffixArray, maximal_repeats


def _shared(a, b):
    n = 0
    while n < min(len(a), len(b)) and a[n] == b[n]:
        n += 1
    return n


def test_against_brute_force():
    rng = random.Random(5)
    for trial in range(120):
        kinds, texts = rng.choice([1, 2, 3]), []
        texts = [bytes(rng.randrange(kinds) for _ in range(rng.randrange(rng.choice([6, 30, 60])))) for _ in range(rng.randrange(1, 6))]
        texts += texts[:1] if trial % 5 == 0 else []
        bounds = np.concatenate([[0], np.cumsum([len(t) for t in texts])])
        array = SuffixArray(np.frombuffer(b"".join(texts), np.uint8), bounds)
        suffix = {int(bounds[i]) + j: t[j:] for i, t in enumerate(texts) for j in range(len(t))}
        ordered = sorted(suffix.values())
        assert [suffix[int(p)] for p in array.order] == ordered
        assert array.prefix.tolist() == [0] * bool(ordered) + [_shared(a, b) for a, b in zip(ordered, ordered[1:], strict=False)]
        least, where = rng.choice([1, 2, 4]), {}
        for i, t in enumerate(texts):
            for a in range(len(t)):
                for b in range(a + least, len(t) + 1):
                    where.setdefault(t[a:b], []).append((i, a))
        want = set()
        for s, at in where.items():
            left = {texts[i][a - 1] if a else -1 - k for k, (i, a) in enumerate(at)}
            right = {texts[i][a + len(s)] if a + len(s) < len(texts[i]) else -1 - k for k, (i, a) in enumerate(at)}
            if len(left) > 1 and len(right) > 1:
                want.add((len(s), tuple(sorted(int(bounds[i]) + a for i, a in at))))
        assert {(n, tuple(sorted(map(int, p)))) for n, p in maximal_repeats(array, least)} == want
