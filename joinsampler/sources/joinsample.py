"""A saved index as a table: reading it draws samples, equality filters on the pattern become the condition."""

from __future__ import annotations

import json
import random
import warnings
from collections.abc import Iterable, Iterator, Mapping
from dataclasses import dataclass
from functools import reduce

import pyarrow as pa
import pyarrow.dataset as ds
import pyarrow.fs as pafs
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, InputPartition, IsNotNull
from pyspark.sql.pandas.types import from_arrow_schema

NAME = "joinsample"
#: Draws that one task looks up together.
BLOCK = 10_000


class SavedIndex:
    """The tables of ``save_index``, read by key: any file system that Arrow knows, by its URI."""

    def __init__(self, path: str) -> None:
        self.fs, self.root = pafs.FileSystem.from_uri(path) if ":" in path else (pafs.LocalFileSystem(), path)
        files = self.fs.get_file_info(pafs.FileSelector(f"{self.root}/manifest"))
        (part,) = [f.path for f in files if "part-" in f.base_name and not f.base_name.startswith(".")]
        with self.fs.open_input_stream(part) as f:
            self.plan = json.loads(f.read())["plan"]

    def table(self, name: str) -> ds.Dataset:
        return ds.dataset(f"{self.root}/{name}", filesystem=self.fs, format="parquet")

    def schema(self) -> pa.Schema:
        found = {}
        for i, c in enumerate(self.plan["components"]):
            for n in c["preorder"]:
                found |= {f.name: f for f in self.table(f"{i}.alias.{n['edge']}").schema.field("_own").type if f.name in n["attrs"]}
        return pa.schema([pa.field("draw", pa.int64()), *(found[a] for a in sorted(found))])

    def rows(self, name: str, wanted: dict[str, set], columns: list[str]) -> list[dict]:
        """Rows whose columns have one of the values wanted: row groups without any are not read."""
        table, where = self.table(name), None
        for column, values in wanted.items():
            one = ds.field(column).isin(pa.array(list(values), table.schema.field(column).type))
            where = one if where is None else where & one
        return table.to_table(columns=columns, filter=where).to_pylist()

    def draw(self, seed: int, draws: range, given: dict[str, object]) -> list[dict]:
        """One uniform result for each number in ``draws``; none at all if the selection has no result."""
        out = [dict(given) for _ in draws]
        for i, c in enumerate(self.plan["components"]):
            for n in c["preorder"]:
                root = n["parent"] is None
                if not self._node(f"{i}.alias.{n['edge']}", f"{i}.sizes" if root else f"{i}.groups.{n['edge']}", c["z"] if root else n["shared"], f"{seed}|{i}.{n['edge']}", draws, out, n["attrs"]):
                    return []
        return out

    def _node(self, alias: str, groups: str, key: list[str], stream: str, draws: range, out: list[dict], attrs: list[str]) -> bool:
        keys = [tuple(r[a] for a in key) for r in out]
        of = lambda r: tuple(r[a] for a in key)
        asked = {a: {k[j] for k in keys} for j, a in enumerate(key)}
        size = {of(r): r for r in self.rows(groups, asked, [*key, "degree", "chunks"])}
        if any(k not in size for k in keys):
            return False
        rng = [random.Random(f"{stream}|{d}") for d in draws]
        coin = lambda r, x: r.randrange(int(x["_sum"])) < int(x["_cut"])
        chunk = [0] * len(out)
        many = [j for j, k in enumerate(keys) if size[k]["chunks"] > 1]
        if many:
            bucket = {j: rng[j].randrange(size[keys[j]]["chunks"]) for j in many}
            tops = self.rows(alias, {**asked, "_no": {-1}, "_bucket": set(bucket.values())}, [*key, "_bucket", "_cut", "_sum", "_own_no", "_mate_no"])
            tops = {(of(r), r["_bucket"]): r for r in tops}
            for j in many:
                x = tops[keys[j], bucket[j]]
                chunk[j] = x["_own_no"] if coin(rng[j], x) else x["_mate_no"]
            heads = self.rows(alias, {**asked, "_no": {chunk[j] for j in many}, "_bucket": {0}}, [*key, "_no", "_n"])
            wide = {(of(r), r["_no"]): r["_n"] for r in heads}
        width = [wide[k, c] if size[k]["chunks"] > 1 else size[k]["degree"] for k, c in zip(keys, chunk, strict=True)]
        buckets = [r.randrange(w) for r, w in zip(rng, width, strict=True)]
        met = self.rows(alias, {**asked, "_no": set(chunk), "_bucket": set(buckets)}, [*key, "_no", "_bucket", "_cut", "_sum", "_own", "_mate"])
        met = {(of(r), r["_no"], r["_bucket"]): r for r in met}
        for j, (k, c, b) in enumerate(zip(keys, chunk, buckets, strict=True)):
            x = met[k, c, b]
            item = x["_own"] if coin(rng[j], x) else x["_mate"]
            out[j].update((a, item[a]) for a in attrs)
        return True


@dataclass
class Draws(InputPartition):
    start: int
    end: int


class JoinSampleReader(DataSourceReader):
    def __init__(self, path: str, k: int, seed: int, attrs: list[str], z: list[str]) -> None:
        self.path, self.k, self.seed, self.attrs, self.z = path, k, seed, attrs, z
        self.given: dict[str, object] = {}

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:
        for f in filters:
            name = f.attribute[0] if isinstance(f, EqualTo) and len(f.attribute) == 1 else None
            if name in self.z and name not in self.given:
                self.given[name] = f.value
            elif not isinstance(f, IsNotNull):
                warnings.warn(f"{f} filters after the draws: fewer than k rows may be left", stacklevel=2)
            yield f  # Spark checks all: see JoinSample on relations that are used twice

    def partitions(self) -> list[InputPartition]:
        if missing := [a for a in self.z if a not in self.given]:
            raise ValueError(f"the index needs an equality for {missing}")
        return [Draws(at, min(at + BLOCK, self.k)) for at in range(0, self.k, BLOCK)] or [Draws(0, 0)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        index, draws = SavedIndex(self.path), range(partition.start, partition.end)
        for d, r in zip(draws, index.draw(self.seed, draws, self.given), strict=False):
            yield d, *(r[a] for a in self.attrs)


class JoinSample(DataSource):
    """Options: ``path`` of a saved index, ``k`` draws, ``seed``. Columns: draw and the attributes of the join.

    Equalities with constants on the attributes of the index's pattern choose the selection, and each must have
    one; any other filter is applied to the draws. Draws depend on seed and number alone, so a repeated task gives
    the same rows. A selection without results gives none.

    One selection for each ``load()``: Spark keeps the reader, and with it the condition, of the first plan over a
    loaded relation. :func:`samples` loads anew for each condition.
    """

    @classmethod
    def name(cls) -> str:
        return NAME

    def schema(self) -> T.StructType:
        return from_arrow_schema(SavedIndex(self.options["path"]).schema())

    def reader(self, schema: T.StructType) -> DataSourceReader:
        index = SavedIndex(self.options["path"])
        return JoinSampleReader(self.options["path"], int(self.options.get("k", 1)), int(self.options.get("seed", 0)), schema.names[1:], index.plan["z"])


def register(spark: SparkSession) -> None:
    """``spark.read.format("joinsample")``; allows filters to reach Python sources in this session."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(JoinSample)


def samples(spark: SparkSession, path: str, given: Mapping[str, object], k: int, seed: int = 0) -> DataFrame:
    """draw and attributes: ``k`` uniform results under the equalities ``given``, through the data source."""
    drawn = spark.read.format(NAME).options(path=path, k=k, seed=seed).load()
    return drawn.filter(reduce(Column.__and__, (F.col(a) == F.lit(v) for a, v in given.items()))) if given else drawn
