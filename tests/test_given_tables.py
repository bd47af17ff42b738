"""Queries that once made their rows up read the given tables."""

import pytest

from seqlattice import experiments, queries
from seqlattice.plans import repair


@pytest.mark.parametrize("name", ["mine_example", "generated_shapes", "generated_patterns", "repair_trace"])
def test_tables_are_read(spark, tmp_path, name):
    with pytest.raises(Exception, match="(?i)path.*not.*exist"):
        queries.queries()[name](spark, str(tmp_path))


def test_mending_an_item_spares_the_days_that_hold_it(spark, sf):
    simulate = experiments._mended_days(spark, sf)
    (log, before), (_, after) = simulate(frozenset()), simulate(frozenset({"view"}))
    held = {r.sid for r in log.where("item = 'view'").collect()}
    was, now = ({r.sid for r in x.where("is_bad").collect()} for x in (before, after))
    assert now == was - held and now < was and before.count() == after.count()
    rates = [r.success for r in repair.repair_loop(simulate, "frequent_event", 3)]
    assert len(rates) > 1 and rates == sorted(rates)
