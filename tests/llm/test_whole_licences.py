"""Licence scans find every notice of a text that holds many."""

import random

import pytest

from noisyseq.llm import licences

SHORT = "copyright 2020 all rights reserved"


def index():
    """The commoner a word is among the notices, the less it counts."""
    templates = licences.public_templates()
    words = [w for t in templates for w in t.words]
    return licences.RareWordIndex(templates, {w: 1 / words.count(w) for w in words})


@pytest.mark.parametrize("labels", [["bsd", "mit"], ["bsd", "mit", "apache-2", "mpl-2", "isc"], sorted(licences.NOTICES)])
def test_many_notices(labels):
    text = " . ".join([SHORT, *(licences.NOTICES[x] for x in labels)])
    _, best = index().scan(licences.words_of(text))
    assert {*labels, "all-rights-reserved"} <= best.keys() and all(best[x] == 1.0 for x in labels)


def test_labels_are_the_phrases_that_stand_in_the_text():
    own = random.Random(5)
    pool = sorted({w for n in licences.NOTICES.values() for w in n.split()})
    for _ in range(300):
        parts = [" ".join(own.choice(pool) for _ in range(30)) for _ in range(3)] + [own.choice(p) for p in own.sample(sorted(licences.KEY_PHRASES.values()), 4)]
        own.shuffle(parts)
        text = " ".join(parts)
        _, best = index().scan(licences.words_of(text))
        assert best.keys() == {x for x, phrases in licences.KEY_PHRASES.items() if any(f" {p} " in f" {text} " for p in phrases)}
