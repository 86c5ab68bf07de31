"""A Spark-native engine that turns mapping documents into graphs of tuples."""


def register(spark) -> None:
    """SQL functions tf_iri, tf_literal and tf_encode for a session."""
    from tupleforge.functions.registry import register as add

    add(spark)
