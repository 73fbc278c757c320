"""Query templates: the columns one set of models serves."""
from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame


class UnknownColumn(ValueError):
    pass


@dataclass(frozen=True)
class QueryTemplate:
    """Range attribute x, dependent attribute y, group attributes and attributes under
    equality; columns are those of the template's view."""

    name: str
    view: str
    x: str
    y: str
    group: tuple[str, ...] = ()
    equals: tuple[str, ...] = ()
    x_kind: str = "continuous"  # or discrete: bounds widen by half a step
    axis: str = "rank"  # where the density is learnt: linear, log or rank
    step: float = 1.0

    @property
    def spread(self) -> float:
        """The step over which a discrete x spreads; 0 for a continuous one."""
        return self.step if self.x_kind == "discrete" else 0.0

    @property
    def keys(self) -> tuple[str, ...]:
        return self.group + self.equals

    @property
    def columns(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys((*self.keys, self.x, self.y)))

    def project(self, df: DataFrame, *more: str) -> DataFrame:
        """Keys in their own type, x and y as doubles; NaN counts as null."""
        from pyspark.sql import functions as F

        number = lambda c: F.nanvl(F.col(c).cast("double"), F.lit(None).cast("double"))
        return df.select(*[F.col(k) for k in self.keys], number(self.x).alias("x"), number(self.y).alias("y"), *more)


def resolve(template: QueryTemplate, df: DataFrame) -> QueryTemplate:
    """The template, once its columns are known to exist."""
    missing = [c for c in template.columns if c not in df.columns]
    if missing:
        raise UnknownColumn(f"{template.name}: no column {', '.join(missing)} in {template.view}")
    return template


TEMPLATES = {
    t.name: t
    for t in (
        QueryTemplate("T01", "lineitem", "ship_day", "l_extendedprice", ("l_returnflag",), x_kind="discrete"),
        QueryTemplate("T02", "lineitem", "ship_day", "l_extendedprice", ("l_suppkey", "l_quantity"), x_kind="discrete"),
        QueryTemplate("T03", "lineitem", "ship_day", "l_extendedprice", ("l_suppkey",), x_kind="discrete"),
        QueryTemplate("T04", "line_parts", "l_quantity", "line_value", ("l_returnflag",), ("l_linestatus",), x_kind="discrete"),
        QueryTemplate("T05", "orders", "order_day", "o_totalprice", ("o_orderpriority",), ("o_orderstatus",), x_kind="discrete"),
        QueryTemplate("T06", "events", "event_hour", "value", ("event_type",)),
        QueryTemplate("T07", "events", "event_hour", "value", ("user_id",), ("event_type",)),
        QueryTemplate("T08", "documents", "n_chars", "n_words", ("lang",), ("source",), x_kind="discrete"),
        QueryTemplate("T09", "order_star", "c_acctbal", "o_totalprice", ("r_name",), ("c_mktsegment",)),
        QueryTemplate("T10", "part", "p_size", "p_retailprice", ("p_brand",), ("p_type",), x_kind="discrete"),
        QueryTemplate("T11", "conversations", "turn", "text_len", ("role",), x_kind="discrete"),
        QueryTemplate("T12", "embeddings", "vec_first", "vec_norm", ("label",)),
        QueryTemplate("T13", "pages", "html_len", "n_links", ("host_suffix",), x_kind="discrete"),
        QueryTemplate("T14", "doc_labels", "n_chars", "n_words", ("quality",), ("toxic",), x_kind="discrete"),
        QueryTemplate("T15", "suppliers", "s_acctbal", "s_acctbal", ("n_name",)),
        QueryTemplate("T16", "benchmark", "text_len", "n_words", x_kind="discrete"),
        QueryTemplate("T17", "lineitem", "ship_day", "l_extendedprice", ("l_returnflag", "l_linestatus", "l_quantity"), x_kind="discrete"),
    )
}
