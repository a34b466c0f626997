"""The engine from SQL, from pyspark.ml pipelines, and as a data source."""

from __future__ import annotations

import dataclasses
import json
from collections.abc import Iterator

import numpy as np
from pyspark.ml import Estimator, Model, Transformer
from pyspark.ml.param import Param, Params, TypeConverters
from pyspark.ml.util import DefaultParamsReadable, DefaultParamsWritable
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..config import CurriculumConfig
from ..operators.attention import LexicalAttention
from ..operators.chunks import chunk_fixed, tokenize
from ..operators.ranks import aggregate_ranks, rank_by_grid, sketch_grid
from ..operators.score import score_documents
from ..operators.synth import gathered, sample_batches, weave
from ..sources.tables import one_per_id
from .expressions import register as register_functions


@F.udtf(returnType="i: int, j: int, distance: int, weight: double")
class AttentionPairs:
    """attention_pairs(tokens, k): the far entries of the lexical matrix of one chunk, for inspection."""

    def eval(self, tokens: list, k: int) -> Iterator[tuple]:
        m = LexicalAttention().matrix(tokens)
        for i, j in zip(*np.nonzero(m)):
            if i - j > k:
                yield int(i), int(j), int(i - j), float(m[i, j])


def register(spark: SparkSession, documents: DataFrame | None = None, cfg: CurriculumConfig | None = None) -> None:
    """fd_tokens, fd_halves, fd_fraction and attention_pairs for SQL; with documents, the views fd_chunks and fd_scores."""
    register_functions(spark)
    spark.udtf.register("attention_pairs", AttentionPairs)
    spark.dataSource.register(AttentionFiles)
    if documents is not None:
        cfg = cfg or CurriculumConfig()
        chunk_fixed(tokenize(documents), cfg.length, cfg.mode).createOrReplaceTempView("fd_chunks")
        score_documents(documents, cfg.length, cfg.ks, alpha=cfg.alpha).createOrReplaceTempView("fd_scores")


class AttentionFiles(DataSource):
    """spark.read.format('attention_npy').load(folder): matrices saved as <chunk_id>.npy, one partition a file, as rows
    (chunk_id, i, j, m) of their nonzero entries. For a folder that is mounted on every machine; sources.tables.read_attention
    reads any store."""

    @classmethod
    def name(cls) -> str:
        return "attention_npy"

    def schema(self) -> str:
        return "chunk_id string, i int, j int, m double"

    def reader(self, schema) -> DataSourceReader:
        return AttentionReader(self.options["path"])


class AttentionReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        import glob

        return [InputPartition(p) for p in sorted(glob.glob(f"{self.path}/*.npy"))]

    def read(self, partition) -> Iterator[tuple]:
        import os

        if partition is None or partition.value is None:
            return
        m = np.load(partition.value, mmap_mode="r")
        chunk = os.path.basename(partition.value)[: -len(".npy")]
        for i in range(m.shape[0]):
            for j in np.flatnonzero(m[i]):
                yield chunk, i, int(j), float(m[i, j])


class Settings(Params):
    """A CurriculumConfig as one JSON parameter, so that stages are saved and read back by pyspark.ml."""

    config = Param(Params._dummy(), "config", "CurriculumConfig as JSON", TypeConverters.toString)

    def cfg(self) -> CurriculumConfig:
        given = json.loads(self.getOrDefault(self.config))
        return CurriculumConfig(**{k: tuple(v) if k == "ks" else v for k, v in given.items()})

    def set_cfg(self, cfg: CurriculumConfig | None):
        return self._set(config=json.dumps(dataclasses.asdict(cfg or CurriculumConfig())))


class DependencyScorer(Transformer, Settings, DefaultParamsReadable, DefaultParamsWritable):
    """documents -> scored chunks."""

    def __init__(self, cfg: CurriculumConfig | None = None):
        super().__init__()
        self.set_cfg(cfg)

    def _transform(self, dataset: DataFrame) -> DataFrame:
        cfg = self.cfg()
        return score_documents(dataset, cfg.length, cfg.ks, LexicalAttention(cfg.beta), cfg.mode, alpha=cfg.alpha)


class RankSelector(Estimator, DefaultParamsReadable, DefaultParamsWritable):
    """fit takes a quantile grid and a cut-off from scored chunks; the model keeps chunks in one map and one narrow sum."""

    share = Param(Params._dummy(), "share", "part of the chunks that is kept", TypeConverters.toFloat)
    cells = Param(Params._dummy(), "cells", "cells of the quantile grid", TypeConverters.toInt)

    def __init__(self, share: float = 0.5, cells: int = 1000):
        super().__init__()
        self._set(share=share, cells=cells)

    def _fit(self, dataset: DataFrame) -> RankModel:
        grid = sketch_grid(dataset, self.getOrDefault(self.cells))
        sums = aggregate_ranks(rank_by_grid(dataset, grid))
        cutoff = sums.agg(F.percentile_approx("score", 1 - self.getOrDefault(self.share), 10_000)).first()[0]
        return RankModel(grid=grid, cutoff=float(cutoff if cutoff is not None else 0))


class RankModel(Model, DefaultParamsReadable, DefaultParamsWritable):
    """Keeps the chunks whose ranks in a frozen grid add up to the cut-off."""

    grid = Param(Params._dummy(), "grid", "cut points and rows of each scale as JSON", TypeConverters.toString)
    cutoff = Param(Params._dummy(), "cutoff", "least rank sum that is kept", TypeConverters.toFloat)

    def __init__(self, grid: dict | None = None, cutoff: float = 0.0):
        super().__init__()
        self._set(grid=json.dumps({str(k): v for k, v in (grid or {}).items()}), cutoff=cutoff)

    def _transform(self, dataset: DataFrame) -> DataFrame:
        grid = {int(k): (cuts, n) for k, (cuts, n) in json.loads(self.getOrDefault(self.grid)).items()}
        return aggregate_ranks(rank_by_grid(dataset, grid)).where(F.col("score") >= self.getOrDefault(self.cutoff))

    def to_json(self) -> str:
        return json.dumps({"cutoff": self.getOrDefault(self.cutoff), "grid": json.loads(self.getOrDefault(self.grid))})


class CurriculumSynthesizer(Transformer, Settings, DefaultParamsReadable, DefaultParamsWritable):
    """kept chunk ids -> samples; documents (not a parameter: they are given anew to a stage that is read back) give the
    tokens."""

    def __init__(self, documents: DataFrame | None = None, cfg: CurriculumConfig | None = None):
        super().__init__()
        self.documents = documents
        self.set_cfg(cfg)

    def _transform(self, dataset: DataFrame) -> DataFrame:
        cfg = self.cfg()
        batches = sample_batches(dataset.select("chunk_id"), cfg.n_docs, cfg.seed, distinct_docs=cfg.distinct_docs)
        return weave(gathered(batches, one_per_id(self.documents), cfg.length), cfg.mix, cfg.seed, parts=cfg.parts, blank=" ")
