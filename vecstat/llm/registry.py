"""What __spark_entry__ adds for this subpackage."""

import corpus_pipeline

from .oracles import ORACLES as _ORACLES
from .queries import QUERIES as _QUERIES

QUERIES = {**_QUERIES, "pipeline": corpus_pipeline.run}
ORACLES = {**_ORACLES, **({"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {})}
