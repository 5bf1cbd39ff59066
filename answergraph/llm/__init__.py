"""Training-data operators: each module holds one operator, its query and, where SQL can say it, its oracle.

Nothing outside this folder imports it.  Functions that run in Python workers are
shipped by value, so executors need the libraries but not this repository.
"""

import importlib
import sys

from pyspark import cloudpickle

#: The operators' modules.
_MODULES = ("token_shards", "toxicity", "pii", "packing", "quality", "line_dedup", "html_text", "embedding_dedup", "piece_codec", "minhash_dedup")


def queries() -> dict:
    found = {}
    for name in _MODULES:
        found |= getattr(importlib.import_module(f"{__name__}.{name}"), "QUERIES", {})
    return found


def oracle_sql() -> dict:
    found = {}
    for name in _MODULES:
        found |= getattr(importlib.import_module(f"{__name__}.{name}"), "ORACLES", {})
    return found


cloudpickle.register_pickle_by_value(sys.modules[__name__])
