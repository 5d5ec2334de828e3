"""Plans: the pipeline, the experiments, and the queries that the entry point registers."""

from . import live, relational, workloads
from .flagship import ORACLE as _FLAGSHIP
from .flagship import flagship

QUERIES = {"segment_documents": flagship, **workloads.QUERIES, **relational.QUERIES, **live.QUERIES}
ORACLES = {"segment_documents": _FLAGSHIP, **workloads.ORACLES, **relational.ORACLES, **live.ORACLES}
