"""The engine a user holds: make models, ask by SQL or by query objects, update, compare."""
from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..models.mdn import NetConfig
from ..models.training import ONE_TASK, ModelSet, TrainConfig, best_of_grid, fit_models
from . import updates
from .catalog import ModelContainer, ModelIndex, ModelStore
from .engine import AqpQuery, answer, answer_keys, finish
from .parser import AqpSelect, CreateModel, DropModel, NotCovered, RefreshModel, ShowModels, parse
from .template import QueryTemplate


class Engine:
    """``tables`` maps view names to frames; they are registered for the exact path too."""

    def __init__(self, spark: SparkSession, tables: dict[str, DataFrame], store: str | None = None):
        self.spark, self.tables = spark, dict(tables)
        self.store = ModelStore(spark, store) if store else None
        self.index = ModelIndex()
        self.container = ModelContainer(load=self.store.load if self.store else None)
        self.names: dict[str, QueryTemplate] = self.store.catalog() if self.store else {}  # what earlier sessions made
        for name, template in self.names.items():
            self.index.add(template, name)

    # --- models

    def create_model(self, template: QueryTemplate, cfg: TrainConfig = TrainConfig(), name: str | None = None) -> ModelSet:
        model = fit_models(self.tables[template.view], template, cfg, name)
        self._publish(model)
        return model

    def _publish(self, model: ModelSet) -> None:
        if self.store:
            self.store.save(model)
        self.container.put(model.name, model)
        self.index.add(model.template, model.name)
        self.names[model.name] = model.template

    def drop_model(self, name: str) -> None:
        if self.store and name in self.names:
            self.store.drop(name)
        self.container.evict(name)
        self.index.drop(name)
        self.names.pop(name, None)

    def update(self, name: str, batch: DataFrame, method: str = "ft") -> ModelSet:
        model = updates.insert(self.container.get(name), batch, method)
        self._publish(model)
        return model

    def answer(self, query: AqpQuery, name: str | None = None, **how) -> DataFrame:
        return answer(self.container.get(name or query.template), query, **how)

    # --- statements

    def sql(self, text: str) -> DataFrame:
        node = parse(text)
        if isinstance(node, CreateModel):
            self._create(node)
            return self.models().where(F.col("model") == node.name)
        if isinstance(node, DropModel):
            self.drop_model(node.name)
            return self.models()
        if isinstance(node, ShowModels):
            return self.models()
        if isinstance(node, RefreshModel):
            self.update(node.name, self.tables[node.view], node.method)
            return self.models().where(F.col("model") == node.name)
        if isinstance(node, AqpSelect):
            name = self._lookup(node)
            if name:
                return self._select(node, self.container.get(name))
        return self._exact(text)

    def _create(self, node: CreateModel) -> None:
        o = node.options
        net = NetConfig(components=int(o.get("m", 10)), epochs=int(o.get("epochs", 30)))
        cfg = TrainConfig(sample=int(o.get("sample", 50_000)), encoder=o.get("encoder", "skipgram"), size=int(o.get("k", 20)), ft=o.get("ft", "sample"), net=net, one_task=int(o.get("one_task", ONE_TASK)))
        template = QueryTemplate(node.name, node.view, node.x, node.y, node.group, node.equals, x_kind=o.get("kind", "continuous"))
        if o.get("grid"):  # the best of the grid is what is kept
            cfg = best_of_grid(self.tables[node.view], template, cfg=cfg)
        self.create_model(template, cfg, node.name)

    def _lookup(self, s: AqpSelect) -> str | None:
        """One model set for all aggregates of the statement, else the exact path."""
        columns = {c for _, c, _ in s.aggregates if c}
        if len(columns) > 1:
            return None
        y = next(iter(columns), None)
        name = self.index.lookup(s.view, s.x, y, set(s.group) | set(s.equals))
        return None if name is None else name

    def _select(self, s: AqpSelect, model: ModelSet) -> DataFrame:
        out = None
        queries = []
        for k, (af, column, alias) in enumerate(s.aggregates):
            of = "x" if column == model.template.x else "y"
            queries.append(AqpQuery(model.name, af, s.lo, s.hi, s.equals, s.group, of, s.lo_open, s.hi_open, qid=k))
        got = finish(answer_keys(model, queries), queries, s.group, model.template.keys)
        aliases = [F.max(F.when(F.col("qid") == k, F.col("estimate"))).alias(a) for k, (_, _, a) in enumerate(s.aggregates)]
        out = got.groupBy(*s.group).agg(*aliases).withColumn("source", F.lit("model"))
        if s.tail:
            out = self.spark.sql(f"SELECT * FROM {{answer}} {_having_to_where(s.tail)}", answer=out)
        return out

    def _exact(self, text: str) -> DataFrame:
        for name, df in self.tables.items():
            df.createOrReplaceTempView(name)
        return self.spark.sql(text).withColumn("source", F.lit("exact"))

    def models(self) -> DataFrame:
        rows = []
        for n in sorted(self.names):
            m = self.container.get(n)
            rows.append((n, m.template.view, m.template.x, m.template.y, ",".join(m.template.keys), m.version, m.sampled, m.model_bytes(), m.ft_kind))
        return self.spark.createDataFrame(rows, "model string, view string, x string, y string, keys string, version int, sampled bigint, bytes bigint, ft string")

    def explain(self, text: str) -> dict:
        """Which path a statement takes, and why not the model's."""
        node = parse(text)
        if isinstance(node, NotCovered):
            return {"path": "exact", "why": node.why}
        if isinstance(node, AqpSelect):
            name = self._lookup(node)
            if not name:
                return {"path": "exact", "why": "no model set has these columns"}
            m = self.container.get(name)
            return {"path": "model", "model": name, "bytes": m.model_bytes(), "keys": list(m.template.keys), "version": m.version}
        return {"path": "statement", "kind": type(node).__name__}


def _having_to_where(tail: str) -> str:
    """HAVING speaks of the answer's columns, which are no longer aggregates."""
    return "WHERE" + tail[6:] if tail[:6].lower() == "having" else tail
