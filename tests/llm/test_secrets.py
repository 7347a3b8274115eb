"""The secret scan against brute force, on base patterns, entropy spans and long odd texts."""

import math
import random
import re
import string
import time
from collections import Counter

import pytest

from tokencascade.llm import secret_scan


def brute_entropy_spans(run):
    """Each window judged by itself, from the definition."""
    if len(run) < 20:
        return []
    words = re.split("[_/=+-]+", run)
    plain = all(re.fullmatch("[A-Za-z]?[a-z]*", w) for w in words[:-1]) and re.fullmatch("[A-Za-z]?[a-z]*[0-9]{0,4}", words[-1])
    if plain or all(re.fullmatch("[A-Z]*", w) for w in words) or len(set(run)) == 1 or run.isdigit():
        return []
    if re.fullmatch("[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}", run) or re.fullmatch("sha(1|256|384|512)-[A-Za-z0-9+/=]+", run):
        return []
    hit = [False] * len(run)
    starts = []
    for i in range(len(run) - 19):
        w = run[i : i + 20]
        e = -sum(n / 20 * math.log2(n / 20) for n in Counter(w).values())
        digits, low, up = sum(c.isdigit() for c in w), any(c.islower() for c in w), any(c.isupper() for c in w)
        if digits in (0, 20):
            continue
        if all(c in "0123456789abcdefABCDEF" for c in w):
            floor = 3.0
        elif low and up:
            floor = 3.6
        elif digits >= 2 and (low or up):
            floor = 3.4
        else:
            continue
        if e >= floor - 1e-9:
            starts.append(i)
    for i in starts:
        hit[i : i + 20] = [True] * 20
    out = []
    for i in starts:  # touching windows are one span
        if out and i <= out[-1][1]:
            out[-1] = (out[-1][0], i + 20)
        else:
            out.append((i, i + 20))
    return [x for x in out if not any(p in run[x[0] : x[1]].lower() for p in ("example", "placeholder", "changeme", "your_", "xxxx"))]


def test_entropy_spans_equal_brute_force():
    rng = random.Random(7)
    pools = [string.ascii_letters + string.digits, string.ascii_lowercase + string.digits, string.ascii_uppercase + string.digits, "0123456789abcdef", "ab1_-", string.ascii_letters + string.digits + "+/_=-"]
    words = ["config", "Value", "some_long_name", "xxxx", "example", "2024", "ABC", "-", "_", "your_"]
    n = 0
    for _ in range(1500):
        parts = [rng.choice(words) if rng.random() < 0.5 else "".join(rng.choices(rng.choice(pools), k=rng.randint(1, 50))) for _ in range(rng.randint(1, 5))]
        run = "".join(parts)
        got = secret_scan.entropy_spans(run) if run else []
        assert got == brute_entropy_spans(run), run
        n += bool(got)
    assert n > 300


@pytest.mark.parametrize("pool", [string.ascii_lowercase + string.digits, string.ascii_uppercase + "234567", string.ascii_letters + string.digits + "+/"])
def test_random_keys_of_each_class_are_found(pool):
    rng = random.Random(3)
    keys = ["".join(rng.choices(pool, k=32)) for _ in range(200)]
    assert sum(any(k == 3 for _, k, _ in secret_scan.spans(f"key {x} end")) for x in keys) >= 190


def test_placeholders_suppress_only_their_span():
    key = "aB3dE5gH7jK9mN1pQ3sT5vX7"
    assert [k for _, k, _ in secret_scan.spans("some_example_path_with_many_words_and_more_of_them/" + key)] == [3]
    assert secret_scan.spans("EXAMPLE" + key) == []


@pytest.mark.parametrize("text", ["-" * 10**6 + "9a" * 10, "a_" * 500_000 + "9a9a", "9" * 10**6, "x" * 10**6 + "1", "=/" * 500_000, "aB3" * 300_000, "ab-" * 300_000 + "9A9a9", "token:" * 200_000, "'\"" * 500_000, "AKIA" * 250_000])
def test_long_runs_take_linear_time(text):
    began = time.time()
    secret_scan.spans(text)
    assert time.time() - began < 10


def test_empty_table_and_clashing_columns(spark):
    df = spark.createDataFrame([(1, "password=abcdefgh1", "x", 2)], "doc_id long, text string, spans string, n_hex int")
    assert secret_scan.scan(df).first().n_assign == 1 and secret_scan.scan(df.limit(0)).count() == 0
    assert secret_scan.redact(df).first().text == "[secret]" and secret_scan.redact(df).columns == df.columns
