"""Functions that run in Python workers, named by module so that worker-side caches live in that module."""

from __future__ import annotations

import pickle
import sys
from collections.abc import Callable
from pathlib import Path

from pyspark import cloudpickle

ROOT = str(Path(__file__).resolve().parents[2])


def task(where: str, *args, **kw) -> Callable:
    """The function "module:name", called as f(data, *args, **kw) in the worker.

    Only this small closure is pickled by value; the module is imported by the worker, from the
    installed package or from this checkout.
    """
    module, name = where.split(":")
    root, packed = ROOT, pickle.dumps((args, kw))

    def run(data):
        import importlib
        import pickle
        import sys

        if root not in sys.path:
            sys.path.append(root)
        call = getattr(importlib.import_module(module), name)  # before the arguments, which may be of its classes
        args, kw = pickle.loads(packed)
        return call(data, *args, **kw)

    return run


def grouped_task(where: str, *args, **kw) -> Callable:
    """Like task(), called as f(key, left, right, *args, **kw) for cogrouped tables."""
    run = task(where, *args, **kw)

    def both(key, left, right):
        return run((key, left, right))

    return both


cloudpickle.register_pickle_by_value(sys.modules[__name__])
