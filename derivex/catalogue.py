"""All registered queries of the library: importing the modules fills the registry."""

from derivex.registry import ORACLES, QUERIES
from derivex.relational import queries as _relational  # noqa: F401
from derivex.streaming import requests as _streaming  # noqa: F401
from derivex.udf import surface as _surface  # noqa: F401
from derivex.workloads import networks as _networks  # noqa: F401
from derivex.workloads import queries as _workloads  # noqa: F401

__all__ = ["ORACLES", "QUERIES"]
