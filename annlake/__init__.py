"""annlake: approximate nearest neighbours over vectors in secondary storage, Spark first."""


def register(spark) -> None:
    """The SQL functions (ann_key, ann_key_eq, ann_key_lt, ann_lcp, ann_prefix, ann_digit) and the table function ann_probes."""
    from annlake.functions import keys
    from annlake.operators import probe

    keys.register(spark)
    probe.register(spark)
