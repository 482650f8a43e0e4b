"""Queries of the decision-set engine and their SQL twins."""

from .extensions import ORACLES as _EXTENSION_SQL
from .extensions import QUERIES as _EXTENSIONS
from .learning import ORACLES as _LEARNING_SQL
from .learning import QUERIES as _LEARNING
from .learning import flagship
from .relational import ORACLES as _RELATIONAL_SQL
from .relational import QUERIES as _RELATIONAL
from .streams import ORACLES as _STREAM_SQL
from .streams import QUERIES as _STREAMS

QUERIES = _LEARNING | _RELATIONAL | _EXTENSIONS | _STREAMS
ORACLES = _LEARNING_SQL | _RELATIONAL_SQL | _EXTENSION_SQL | _STREAM_SQL
