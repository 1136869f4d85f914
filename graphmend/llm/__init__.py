"""Operators for large training-data pipelines (tokenising, filtering, deduplication).

Nothing outside this folder imports it.  Every module is pickled by value, so
that executors need no copy of the package on their own path.
"""

import importlib

from pyspark import cloudpickle

_MODULES = (
    "common", "hashing", "bpe", "chat", "exact", "toxicity", "bagminhash",
    "urls", "langid", "substrings", "quality", "decontaminate", "boosting", "queries",
)

for _name in _MODULES:
    cloudpickle.register_pickle_by_value(importlib.import_module(f"{__name__}.{_name}"))
