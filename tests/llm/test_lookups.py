"""Lookups by differences from a hub: no pair over the threshold is lost, and few others are met."""

import random

import pytest

from corecomm.llm import minmax


def members_of(seed, far):
    rng = random.Random(seed)
    base = list(range(100))
    sets = {0: base}
    for i in range(1, 121):
        gone = set(rng.sample(base, rng.randrange(4, far)))
        shared = [1000 + x for x in rng.sample(range(60), rng.randrange(2, 9))]
        sets[i] = [x for x in base if x not in gone] + shared + [10_000 + 100 * i + k for k in range(rng.randrange(2, 10))]
    for i in range(121, 131):  # texts made from far members
        sets[i] = sets[i - 100][1:] + [900_000 + i]
    return sets


@pytest.mark.parametrize(("seed", "far", "part"), [(1, 20, 4), (2, 40, 10)])
def test_lookups_lose_no_pair_and_meet_few(spark, seed, far, part):
    percent, sets = 80, members_of(seed, far)
    similar = lambda a, b: 100 * len(set(a) & set(b)) >= percent * len(set(a) | set(b))
    home = {i: b"h" if i == 0 or similar(s, sets[0]) else b"c%d" % i for i, s in sets.items()}
    key = {i: b"%03d" % i for i in sets}
    members = spark.createDataFrame([(bytearray(key[0]), bytearray(key[i]), len(s), bytearray(home[i]), bytearray(b"h")) for i, s in sets.items() if i], "hub binary, cid binary, n long, comp binary, home binary")
    frame = spark.createDataFrame([(bytearray(key[i]), s) for i, s in sets.items()], "cid binary, shingles array<long>")
    got = {(int(bytes(a)), int(bytes(b))) for a, b in minmax._by_difference(members, frame, percent).collect()}
    apart = [(a, b) for a in sets for b in sets if 0 < a < b and home[a] != home[b]]
    want = {(a, b) for a, b in apart if similar(sets[a], sets[b])}
    assert want and want <= got
    assert len(got) <= len(want) + len(apart) // part
