"""Layouts that queries of one session share."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..functions.model import Box, Decomposition, Domain, LodSpec, PartitionFactor, file_count
from ..operators import grid, metadata, writer
from ..operators.reader import Layout
from ..sources import particles
from ..sources.stage import fresh_path

D8, F2 = Decomposition(8, 8, 8), PartitionFactor(2, 2, 2)
CFG = writer.LayoutConfig(D8, F2, attrs=("discount", "tax"))
FACTOR2 = writer.LayoutConfig(D8, F2)
FPP = writer.LayoutConfig(D8, PartitionFactor.per_patch())
BOX = Box((5.0, 20000.0, 100.0), (15.0, 40000.0, 500.0))
BOX2 = Box((10.0, 30000.0, 300.0), (25.0, 60000.0, 900.0))
SPEC = LodSpec(4, 32, 2)

_written: dict[tuple, str] = {}


def layout(spark: SparkSession, sf_dir: str, cfg: writer.LayoutConfig = CFG) -> Layout:
    """The lineitem layout of this session, written at its first use."""
    key = spark.sparkContext.applicationId, sf_dir, cfg
    if key not in _written:
        path = fresh_path(spark, "layout")
        writer.write_layout(particles.particles_lineitem(spark, sf_dir), path, cfg)
        _written[key] = path
    return Layout(spark, _written[key])


def routed(spark: SparkSession, sf_dir: str, cfg: writer.LayoutConfig = CFG, source=particles.particles_lineitem) -> DataFrame:
    return writer.routed(source(spark, sf_dir), cfg)[0]


def index(spark: SparkSession, sf_dir: str, cfg: writer.LayoutConfig = CFG) -> DataFrame:
    """The index that a layout of the table gets, made of its rows at each call: it depends on no layout of the session."""
    return metadata.build(routed(spark, sf_dir, cfg), cfg.decomp.ranks, file_count(cfg.decomp, cfg.factor), cfg.attrs)


def ordered(spark: SparkSession, sf_dir: str, cfg: writer.LayoutConfig = CFG, source=particles.particles_lineitem) -> DataFrame:
    return writer.logical_layout(source(spark, sf_dir), cfg)


def domain(spark: SparkSession, sf_dir: str, source=particles.particles_lineitem) -> Domain:
    return grid.domain_of(source(spark, sf_dir))
