from gramloom.plans import catalog, experiments, sqlforms, streams  # noqa: F401


def test_small_compiled_model_is_of_the_customers_names(spark, sf_tiny):
    names = [r.c_name for r in spark.read.parquet(f"{sf_tiny}/customer.parquet").select("c_name").collect()]
    got = {r.gram for r in catalog.QUERIES["compiled_toy"](spark, sf_tiny).collect()}
    assert got == {""} | {t[i : i + k] for t in names for k in (1, 2, 3) for i in range(len(t) - k + 1)}
