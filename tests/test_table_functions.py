"""Table functions run beside the rows of a given table."""

import __spark_entry__ as entry


def test_table_functions_take_each_customer(spark, data):
    out = entry.queries()["table_functions"](spark, data)
    assert any(f.endswith("customer.parquet") for f in out.inputFiles())
    customers = spark.read.parquet(f"{data}/customer.parquet").count()
    assert out.filter("what = 'point'").count() == 5 * customers and out.filter("what = 'slice'").select("id").distinct().count() == customers
