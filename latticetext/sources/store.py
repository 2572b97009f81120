"""Tables that outlive a step: staged tables, models and cut corpora, by epoch."""

from __future__ import annotations

import json
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; a folder of this machine only where Spark itself is local."""
    conf = spark.sparkContext.getConf()
    base = conf.get("spark.checkpoint.dir", None)
    if not base:
        if not conf.get("spark.master", "").startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        base = f"file://{tempfile.gettempdir()}/latticetext"
    return base.rstrip("/")


def staged(df: DataFrame, what: str = "stage", by: str | None = None) -> DataFrame:
    """The rows, written and read again: the plan behind them is cut, and a lost executor costs no recomputation of it.

    by: a column whose values have files of their own, so that a filter on it reads only those.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}"
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._latticetext_path = path
    return out


def dropped(df: DataFrame) -> None:
    """Deletes a table that staged() gave and nothing will read again; others stay."""
    path, spark = getattr(df, "_latticetext_path", None), df.sparkSession
    if path:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def save_model(model, path: str, epoch: int = 0) -> None:
    """Counts under path/<table>/epoch=N; the scalars go last, so a model that can be loaded is whole."""
    spark = model.tokens.sparkSession
    for name in ("tokens", "chars", "bigrams"):
        getattr(model, name).write.mode("overwrite").parquet(f"{path}/{name}/epoch={epoch}")
    meta = {"total": model.total, "total_chars": model.total_chars, "types": model.types, "priors": vars(model.priors), "char_base": model.char_base, "end_symbol": model.end_symbol}
    spark.createDataFrame([(json.dumps(meta),)], "meta string").coalesce(1).write.mode("overwrite").text(f"{path}/meta/epoch={epoch}")


def load_model(spark: SparkSession, path: str, epoch: int = 0):
    from latticetext.config import SmoothingPriors
    from latticetext.operators.lm import NestedUnigramModel

    meta = json.loads(spark.read.text(f"{path}/meta/epoch={epoch}").first()[0])
    tables = [spark.read.parquet(f"{path}/{name}/epoch={epoch}") for name in ("tokens", "chars", "bigrams")]
    return NestedUnigramModel(*tables, total=meta["total"], total_chars=meta["total_chars"], types=meta["types"], priors=SmoothingPriors(**meta["priors"]), char_base=meta["char_base"], end_symbol=meta["end_symbol"])


def save_joint(model, path: str) -> None:
    """A joint model: its counts as tables, its weights and token list as one row (as large as the parameters), the rest as JSON."""
    import io
    from dataclasses import asdict

    import numpy as np

    spark, held = model.spark, io.BytesIO()
    np.savez(held, table=model.cache.table, **{f"p_{k}": v for k, v in model.params.items()})
    for name in ("counts", "initial", "bigrams"):
        if getattr(model, name) is not None:
            getattr(model, name).write.mode("overwrite").parquet(f"{path}/{name}")
    meta = {"config": asdict(model.config), "shape": asdict(model.shape), "slots": list(model.cache.slots.items()), "fixed": type(model.cache).__name__ == "FixedVocabulary", "epoch": model.epoch, "history": model.history, "tables": [n for n in ("counts", "initial", "bigrams") if getattr(model, n) is not None]}
    spark.createDataFrame([(json.dumps(meta), bytearray(held.getvalue()))], "meta string, weights binary").coalesce(1).write.mode("overwrite").parquet(f"{path}/model")


def load_joint(spark: SparkSession, path: str, cutter=None):
    """The model of save_joint(); cutter: the fixed cutter of a model that has one, as code isn't saved."""
    import io

    import numpy as np

    from latticetext.config import from_dict
    from latticetext.operators.cache import FixedVocabulary, TokenCache
    from latticetext.operators.nets import Shape
    from latticetext.plans.joint import JointModel

    row = spark.read.parquet(f"{path}/model").first()
    meta, held = json.loads(row["meta"]), np.load(io.BytesIO(bytes(row["weights"])))
    config, shape = from_dict(meta["config"]), Shape(**meta["shape"])
    cache = FixedVocabulary([t for t, _ in meta["slots"]], shape.d_token) if meta["fixed"] else TokenCache(config.cache.size, config.cache.policy, shape.d_token)
    cache.slots.update(meta["slots"])
    cache.table = held["table"]
    tables = {n: spark.read.parquet(f"{path}/{n}") if n in meta["tables"] else None for n in ("counts", "initial", "bigrams")}
    return JointModel(spark, shape, {k[2:]: held[k] for k in held.files if k.startswith("p_")}, cache, tables["counts"], tables["initial"], config, cutter, [tuple(h) for h in meta["history"]], meta["epoch"], tables["bigrams"])


def write_tokens(df: DataFrame, path: str, buckets: int = 64) -> None:
    """A cut corpus, clustered by a hash of the sentence so that epochs read what they wrote side by side."""
    df.repartition(buckets, "sent_id").sortWithinPartitions("sent_id").write.mode("overwrite").parquet(path)
