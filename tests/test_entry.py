import __spark_entry__ as driver


def test_entry_and_names(spark):
    assert driver.entry(spark).count() == 1500  # every order
    assert set(driver.oracle_sql()) <= set(driver.queries())
    assert len(driver.queries()) > 90
