"""Experiment workloads: importing this package fills the registry."""

import importlib
import pkgutil

from .registry import ORACLE_SQL, QUERIES

for _m in pkgutil.iter_modules(__path__):
    if _m.name != "registry":
        importlib.import_module(f"{__name__}.{_m.name}")

__all__ = ["ORACLE_SQL", "QUERIES"]
