"""Near duplicates in and beside a cluster that is larger than a small node, at the sizes that production uses."""

import random

import pytest

from noisyseq.llm import neardup

from test_operators import SCHEMA, brute_components


def cluster(seed: int, copies: int, words: int = 102) -> list[str]:
    """Copies of a text with few edits, chains that lead away from it edit by edit, and prefixes on both sides of 85 of 100 shingles."""
    own = random.Random(seed)
    base = [f"b{i}" for i in range(words)]

    def edited(text: list[str], n: int, tag: str) -> list[str]:
        out = list(text)
        for j, spot in enumerate(own.sample(range(words), n)):
            out[spot] = f"{tag}_{j}"
        return out

    texts = [edited(base, own.choice((0, 1, 1, 2, 2, 3)), f"c{i}") for i in range(copies)]
    for chain in range(12):
        at = own.choice(texts)
        for step in range(6):
            at = edited(at, own.choice((1, 2)), f"d{chain}_{step}")
            texts.append(at)
    texts += [at[:n] for at in own.sample(texts, 25) for n in (86, 87)]
    for i in range(20):  # pairs apart from the cluster, exactly at the threshold and just below
        alone = [f"p{i}_{j}" for j in range(102)]
        texts += [alone, alone[: 87 - i % 2]]
    own.shuffle(texts)
    return [" ".join(t) for t in texts]


@pytest.mark.parametrize("seed", [1, 2])
def test_large_cluster(spark, seed):
    assert neardup.SMALL_NODE == 512
    rows = [(i, t, "en", "s", 0) for i, t in enumerate(cluster(seed, 620))]
    docs = spark.createDataFrame(rows, SCHEMA).repartition(4)
    found = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(docs, 3, 85).collect()}
    assert found == brute_components(rows, 3, 85)


def test_partners_of_members_that_leave_are_in_the_ball():
    own, size, percent = random.Random(3), 64, 85
    least = neardup.sketch_threshold(size, percent)
    for _ in range(2000):
        pivot = [own.randrange(256) for _ in range(size)]
        x = [v if own.random() < 0.9 else own.randrange(256) for v in pivot]
        y = [v if own.random() < 0.75 else own.randrange(256) for v in x]
        same = lambda a, b: sum(p == q for p, q in zip(a, b, strict=True))
        if neardup.places(size, same(pivot, x), percent)[2] and same(x, y) >= least:
            assert neardup.places(size, same(pivot, y), percent)[1]
