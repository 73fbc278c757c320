"""The lookup index from queries to model sets, the cache of models and their store."""
from __future__ import annotations

import json
import uuid
from collections import OrderedDict
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..models.axis import Axis
from ..models.mdn import MixtureNetwork, NetConfig
from ..models.training import ModelSet, TrainConfig
from ..sources.lineage import exists
from .template import QueryTemplate


class ModelIndex:
    """(view, x, y) to the model sets that could answer, by hash; a set fits if it has all keys.
    A set stands under its own columns, under none for a query without a range or without a
    value, and under x as the value."""

    def __init__(self):
        self.held: dict[tuple, dict[str, frozenset]] = {}

    def add(self, t: QueryTemplate, name: str) -> None:
        self.drop(name)
        for x in (t.x, None):
            for y in {t.y, t.x, None}:
                self.held.setdefault((t.view, x, y), {})[name] = frozenset(t.keys)

    def drop(self, name: str) -> None:
        for sets in self.held.values():
            sets.pop(name, None)

    def lookup(self, view: str, x: str | None, y: str | None, keys: set[str]) -> str | None:
        """The set with the fewest keys that has all of ``keys``; None is a miss. A missing
        x (no range) or y (COUNT only) matches any."""
        fits = [(len(k), name) for name, k in self.held.get((view, x, y), {}).items() if keys <= k]
        return min(fits)[1] if fits else None


class ModelContainer:
    """Model sets in memory, the least recently used leaving beyond a number of bytes."""

    def __init__(self, most_bytes: int = 1 << 30, load=None):
        self.most, self.load, self.held, self.size = most_bytes, load, OrderedDict(), {}

    def put(self, name: str, model: ModelSet, size: int | None = None) -> None:
        self.held[name] = model
        self.held.move_to_end(name)
        self.size[name] = model.model_bytes() if size is None else size
        while sum(self.size[n] for n in self.held) > self.most and len(self.held) > 1:
            self.evict(next(iter(self.held)))

    def get(self, name: str) -> ModelSet | None:
        if name in self.held:
            self.held.move_to_end(name)
            return self.held[name]
        model = self.load(name) if self.load else None
        if model is not None:
            self.put(name, model)
        return model

    def evict(self, name: str) -> None:
        self.held.pop(name, None)
        self.size.pop(name, None)


MODEL_ROWS = "model_id string, template string, role string, version int, config string, data binary, bytes bigint"


MANIFEST = "seq bigint, model_id string, version int, folder string, template string, stream string, batch_id bigint"


class ModelStore:
    """Model sets as Parquet: a folder of its own for each save, never changed once written,
    and a manifest row that makes it visible after its files are complete. A save that broke
    off leaves a folder that no row names. One writer at a time; later rows win."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def save(self, m: ModelSet, stream: str | None = None, batch_id: int | None = None) -> None:
        """Stores a version, with the stream's batch that made it if there is one."""
        folder = f"{m.name}/v{m.version}-{uuid.uuid4().hex[:12]}"
        base = f"{self.path}/{folder}"
        rows = []
        for role, net in (("density", m.density), ("regression", m.regression)):
            meta, data = net.to_row()
            rows.append((m.name, m.template.name, role, m.version, meta, bytearray(data), net.bytes()))
        about = {"template": asdict(m.template), "train": asdict(m.cfg), "rows": m.rows, "sampled": m.sampled, "x": [m.x_min, m.x_max], "ft": m.ft_kind, "axis": m.axis.to_json()}
        rows.append((m.name, m.template.name, "about", m.version, json.dumps(about), bytearray(), 0))
        self.spark.createDataFrame(rows, MODEL_ROWS).coalesce(1).write.parquet(f"{base}/models")
        m.ft.write.parquet(f"{base}/ft")
        m.vectors.write.parquet(f"{base}/vectors")
        self._note(m.name, m.version, folder, json.dumps(asdict(m.template)), stream, batch_id)

    def drop(self, name: str) -> None:
        """Hides all versions of a set from now on; their files stay."""
        self._note(name, -1, None, None, None, None)

    def _note(self, *row) -> None:
        seq = (self.manifest().agg(F.max("seq")).first()[0] or 0) + 1
        self.spark.createDataFrame([(seq, *row)], MANIFEST).coalesce(1).write.mode("append").parquet(f"{self.path}/_manifest")

    def manifest(self) -> DataFrame:
        """All rows ever noted; none for a store that doesn't exist yet."""
        if not exists(self.spark, f"{self.path}/_manifest"):
            return self.spark.createDataFrame([], MANIFEST)
        return self.spark.read.schema(MANIFEST).parquet(f"{self.path}/_manifest")

    def live(self) -> DataFrame:
        """Manifest rows of the sets that are not dropped, since they were last dropped."""
        rows = self.manifest()
        gone = rows.where("folder IS NULL").groupBy(F.col("model_id").alias("dropped")).agg(F.max("seq").alias("until"))
        after = rows.join(gone, rows["model_id"] == gone["dropped"], "left").where("folder IS NOT NULL AND (until IS NULL OR seq > until)")
        return after.drop("dropped", "until")

    def catalog(self) -> dict[str, QueryTemplate]:
        """Names and templates of all live sets; as many rows as sets."""
        got = self.live().groupBy("model_id").agg(F.max_by("template", "seq").alias("template")).collect()
        return {r["model_id"]: template_of(json.loads(r["template"])) for r in got}

    def last_batch(self, name: str, stream: str) -> int | None:
        """The highest batch of a stream that a live version of the set has taken."""
        return self.live().where((F.col("model_id") == name) & (F.col("stream") == stream)).agg(F.max("batch_id")).first()[0]

    def load(self, name: str, version: int | None = None) -> ModelSet | None:
        rows = self.live().where((F.col("model_id") == name) & (F.lit(version is None) | (F.col("version") == F.lit(version))))
        found = rows.agg(F.max_by("folder", "seq").alias("folder"), F.max_by("version", "seq").alias("version")).first()
        if found["folder"] is None:
            return None
        base = f"{self.path}/{found['folder']}"
        got = {r["role"]: r for r in self.spark.read.schema(MODEL_ROWS).parquet(f"{base}/models").collect()}
        about = json.loads(got["about"]["config"])
        train = TrainConfig(**{**about["train"], "net": NetConfig(**about["train"]["net"])})
        nets = {r: MixtureNetwork.from_row(got[r]["config"], bytes(got[r]["data"])) for r in ("density", "regression")}
        return ModelSet(name, template_of(about["template"]), train, about["rows"], about["sampled"], self.spark.read.parquet(f"{base}/ft"), self.spark.read.parquet(f"{base}/vectors"), nets["density"], nets["regression"], *about["x"], Axis(**about["axis"]), about["ft"], found["version"])


def template_of(fields: dict) -> QueryTemplate:
    return QueryTemplate(**{**fields, "group": tuple(fields["group"]), "equals": tuple(fields["equals"])})
