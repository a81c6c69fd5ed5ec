"""Small registers."""


def register_rows(spark, rows):
    """(owner, rid, entity, day, last_name) rows."""
    return spark.createDataFrame(rows, "owner int, rid long, entity long, day int, last_name string")
