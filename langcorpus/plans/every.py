"""All named queries: importing the modules registers them."""

from . import baselines, ledger, measures, web, whole  # noqa: F401
from .catalog import ORACLES, QUERIES  # noqa: F401
