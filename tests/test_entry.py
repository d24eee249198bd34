"""The driver's entry points."""

import __spark_entry__ as driver


def test_entry_runs_and_names_agree(spark, small):
    assert driver.entry(spark).count() > 0
    assert set(driver.oracle_sql()) <= set(driver.queries())


def test_core_stands_without_the_text_operators(monkeypatch):
    monkeypatch.setattr(driver.importlib.util, "find_spec", lambda name: None)
    names = driver.queries()
    assert "rank_winners" in names and not any(n[:2] == "op" and n[2].isdigit() for n in names)
