"""Every method, baseline, measure and operator as a query over a folder of tables."""
from . import exact, experiments, literal_nets, mixtures, models, relational, samples, streams  # noqa: F401
from .base import QUERIES, SQL  # noqa: F401
