from fractions import Fraction

import pytest

from motif_engine.plans import iomodel
from motif_engine.plans.patterns import CATALOGUE, Anatomy, Pattern

COVER = {"triangle": (3, 6), "wedge": (4, 2), "path4": (4, 2), "star3": (6, 6), "c4": (4, 8), "diamond": (4, 4), "k4": (4, 24),
         "tailed": (4, 2), "c5": (5, 10), "house": (5, 2), "k5": (5, 120), "bull": (6, 2), "bowtie": (5, 8), "c6": (6, 12),
         "k23": (6, 12), "six_attributes": (6, 4)}


@pytest.mark.parametrize("name", COVER)
def test_cover_number_and_automorphisms(name):
    p = CATALOGUE[name]
    assert p.rho == p.vertex_packing == Fraction(COVER[name][0], 2)
    assert len(p.automorphisms) == COVER[name][1]
    assert Fraction(len(p.vertices), 2) <= p.rho <= len(p.vertices) - 1


@pytest.mark.parametrize("text", ["A-A", "A-B,B-A", "A-B,C-D"])
def test_bad_patterns(text):
    with pytest.raises(ValueError):
        Pattern.parse(text)


def test_anatomy_of_six_attributes():
    an = Anatomy(CATALOGUE["six_attributes"], frozenset("DE"))
    assert set(an.subsumed) == {("D", "E")} and an.border == set("ABF") and an.isolated == {"F"}


def test_bounds():
    assert iomodel.lower_bound(1e6, 100, 10, 1.5) == pytest.approx(1e9 / (10 * 10))
    t = dict(iomodel.table(1e6, 100, 10, 3, 1.5))
    assert t["previous best"] > t["decomposition"] == t["triangle deterministic"]
