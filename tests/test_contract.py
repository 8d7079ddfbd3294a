"""Expected values measured on the given tables, and the shape of the contract."""

import pytest

import __spark_entry__ as entry
from propbounds import registry
from propbounds.operators.bounds import mine
from propbounds.sources.kbs import load_kb

SF = "/root/testdata/sf0.01"
EXPECTED = [
    ("part", "Part", "suppliedBy", "una", False, (14, 38, 4)),
    ("part", "Part", "suppliedBy", "una2", False, (13, 40, 164)),
    ("part", "Part", "size", "una2", False, (1, 1, 191)),
    ("order", "Order", "hasLine", "una2", False, (1, 8, 300)),
    ("order", "Order", "hasSupplier", "una2", False, (1, 8, 235)),
    ("nation", "Nation", "hasSupplier", "una2", False, (1, 7, 1)),
    ("corpus", "Document", "source", "una2", False, (1, 1, 60)),
    ("corpus", "Document", "quality", "una2", True, (0, 1, 0)),
    ("web", "Host", "hasPage", "una2", False, (1, 9, 4)),
    ("dialogue", "Conversation", "systemTurn", "una2", True, (0, 0, 24)),
]


@pytest.mark.parametrize(("kb", "type_", "p", "assumption", "zero", "want"), EXPECTED)
def test_measured_bounds(spark, kb, type_, p, assumption, zero, want):
    found = mine(load_kb(spark, SF, kb), type_, assumption=assumption, zero_fill=zero)
    r = found.where(found["properties"][0] == p).first()
    assert (r["lower"], r["upper"], r["outliers_above"] + r["outliers_below"]) == want


def test_entry_and_registry(spark):
    assert entry.entry(spark).count() == 6
    assert set(registry.oracle_sql()) <= set(registry.queries())
    assert set(entry.oracle_sql()) <= set(entry.queries())
