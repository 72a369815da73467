"""Functions of this package travel to the executors by value, so that a cluster needs no copy of it installed."""

import sys

from pyspark import cloudpickle


def by_value(package: str) -> None:
    cloudpickle.register_pickle_by_value(sys.modules[package])
