"""Block compression and analytics of token streams on Spark.

The short names below are the way in; everything else is in the submodules. They are imported when first used, so that
a worker loads what its task needs and no more.
"""

from importlib import import_module

_PLACES = {
    "compare": ("workloads", "measure_streams"),
    "cot_columns": ("operators.relational", "cot_columns"),
    "decode": ("sources.archive", "decode"),
    "encode": ("sources.archive", "encode"),
    "final_order": ("operators.correlate", "final_order"),
    "report": ("operators.measures", "sizes"),
    "stream_encode": ("streaming.blocks", "to_archive"),
    "train": ("operators.train", "choose"),
}
__all__ = sorted(_PLACES)


def __getattr__(name: str) -> object:
    if name not in _PLACES:
        raise AttributeError(name)
    module, attribute = _PLACES[name]
    return getattr(import_module(f".{module}", __name__), attribute)
