"""Cutting lineage in the shared checkpoint folder."""

from pyspark.sql import DataFrame


def shared_folder(spark, name: str) -> str:
    """Below the folder that driver and executors share; on one machine the warehouse will do, on a cluster it must be named."""
    own = spark.conf.get("spark.checkpoint.dir", None)
    if own is None and not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return f"{(own or spark.conf.get('spark.sql.warehouse.dir')).rstrip('/')}/{name}"


def saved(df: DataFrame) -> DataFrame:
    """``df`` checkpointed where all executors can read it again; the session's folder if it names one."""
    spark = df.sparkSession
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(shared_folder(spark, "_checkpoints"))
    return df.checkpoint()


def importable(spark) -> None:
    """Python workers find this library where the driver found it."""
    import os

    import closedstream

    root, env = os.path.dirname(os.path.dirname(os.path.abspath(closedstream.__file__))), spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (root, env.get("PYTHONPATH", "")) if x)
