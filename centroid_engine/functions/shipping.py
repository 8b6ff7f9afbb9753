"""How functions reach the executors."""

from __future__ import annotations

import sys


def by_value(module: str) -> None:
    """Send the functions of ``module`` to executors whole, so that they need not have this package installed."""
    from pyspark import cloudpickle

    cloudpickle.register_pickle_by_value(sys.modules[module])
