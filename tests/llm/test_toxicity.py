"""The class-conditional models against their definition, computed by plain loops over a small corpus."""

import math
import zlib
from collections import Counter, defaultdict

import numpy as np

from tokencascade.llm import toxicity

IDS = {r: [i for i in range(600) if zlib.crc32(str(i).encode()) % 3 == r] for r in range(3)}


def off(n):
    return 0 if n == 0 else toxicity.DISCOUNTS[min(n, 3) - 1]


class Brute:
    """p(byte | history) of each class, from dictionaries of counts."""

    def __init__(self, docs):
        self.c = {1: Counter(), 0: Counter()}
        for text, label in docs:
            for w in set(toxicity.words(text)):
                for h, x in self.pieces(w):
                    self.c[label][h, x] += 1
        long = set(self.c[0]) | set(self.c[1])
        self.short = Counter()
        for h, x in long:
            self.short[h[-2:], x] += 1
        self.alone = Counter(x for _, x in self.short)
        self.after = defaultdict(lambda: defaultdict(Counter))
        for label in (0, 1):
            for (h, x), n in self.c[label].items():
                self.after[label][h][x] = n

    @staticmethod
    def pieces(w):
        edged = b"^" + w + b"$"
        return [(edged[max(0, i - 7) : i], edged[i]) for i in range(1, len(edged))]

    def shared(self, two, x):
        alone = (self.alone[x] + 1) / (sum(self.alone.values()) + 256)
        every = {y: n for (t, y), n in self.short.items() if t == two}
        if not every:
            return alone
        total, d = sum(every.values()), toxicity.DISCOUNTS[0]
        return max(every.get(x, 0) - d, 0) / total + d * len(every) / total * alone

    def p(self, label, h, x):
        after = self.after[label].get(h)
        if not after:
            return self.shared(h[-2:], x)
        total = sum(after.values())
        return (after[x] - off(after[x])) / total + sum(map(off, after.values())) / total * self.shared(h[-2:], x)


def test_models_equal_their_definition(spark):
    rng = np.random.default_rng(4)
    parts = ["an", "the", "er", "ing", "ge", "ü", "x1", "tion", "s"]
    word = lambda: "".join(rng.choice(parts, rng.integers(1, 5)))
    rows = [(i, " ".join(word() for _ in range(12)) + (" idiotic clown" if i % 4 == 0 else "") + " %$ Same", int(i % 4 == 0), r) for r in (0, 2) for i in IDS[r][:25]]
    packed = toxicity.pack(spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string"))
    known = spark.createDataFrame([(i, y, r) for i, _, y, r in rows], "doc_id long, label int, part int")
    table = toxicity.model(toxicity.gram_counts(packed, known)).toPandas()
    history = table["history"].to_numpy()
    order = np.argsort(history)
    new = [b"anting", b"idiotic", b"clowns", b"zzz", b"the", b"a", "ü1".encode(), b"ergetionsthe"]
    for docs, back, ratio in (([(t, y) for _, t, y, r in rows if r == 0], "back_0", "ratio_0"), ([(t, y) for _, t, y, _ in rows], "back", "ratio")):
        brute = Brute(docs)
        blobs = [toxicity._joined(history[some].astype("<u8"), table[back].to_numpy()[some], [table["next"][i] for i in some], [table[ratio][i] for i in some]) for some in np.array_split(order, 3)]
        got, count = toxicity.Known(blobs).word_ratios(new)
        for w, value, n in zip(new, got, count, strict=True):
            pieces = brute.pieces(w)
            assert n == len(pieces)
            assert math.isclose(value, sum(math.log(brute.p(1, h, x) / brute.p(0, h, x)) for h, x in pieces), abs_tol=2e-5), w
        for label in (0, 1):  # the probabilities after a history add up to one
            for h in (b"^", b"^the", b"^idiot"):
                assert math.isclose(sum(brute.p(label, h, x) for x in range(256)), 1, abs_tol=1e-9)


def test_table_grows_with_the_labelled_words(spark):
    letters = "abcdefghijklmnopqrstuvwxyz"
    each = [a + b + c + d for a in letters for b in letters for c in letters for d in "aeiou"]
    i, j = IDS[0][0], IDS[2][0]
    packed = toxicity.pack(spark.createDataFrame([(i, " ".join(each[:40000])), (j, " ".join(each[40000:]))], "doc_id long, text string"))
    counted = toxicity.gram_counts(packed, spark.createDataFrame([(i, 1, 0), (j, 0, 2)], "doc_id long, label int, part int"))
    want = {p for w in each for p in Brute.pieces(w.encode())}
    assert counted.count() == len(want) > 90_000


def test_odd_tables(spark):
    docs = spark.createDataFrame([(1, None, 5, "x"), (2, "", 5, "x"), (2, "one word", 5, "x"), (None, "two words", 5, "x")], "doc_id long, text string, n int, words string")
    labels = spark.createDataFrame([(1, 1, 2), (2, None, 2), (None, 1, 2)], "doc_id long, toxic int, label int")
    rows = toxicity.score(docs, labels).collect()
    assert sorted(str(r.doc_id) for r in rows) == ["1", "2", "2", "None"] and all(0 <= r.score <= 1 for r in rows)
    assert toxicity.score(docs.limit(0), labels).count() == 0
    long = spark.createDataFrame([(IDS[1][0], "kind words " * 300_000)], "doc_id long, text string")
    assert 0 <= toxicity.score(long, labels).first().score <= 1
