"""Imports every module that registers queries."""

from .functions import scalars, udfs  # noqa: F401
from .operators import corpus, relational  # noqa: F401
from .queries import costs, methods, training  # noqa: F401
from . import workloads  # noqa: F401,E402,I001
from .sources import connectors  # noqa: F401
from .streaming import events  # noqa: F401
