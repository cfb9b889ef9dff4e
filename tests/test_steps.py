import pytest

from gleaner.plans import registry


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_step_agrees_with_sql(same, name):
    same(registry.QUERIES[name], registry.ORACLES[name])
