"""Corpus-preparation operators for large text collections.

Nothing outside this package imports it.  Worker-side functions are shipped
by value, so executors need no installed copy of the repository.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
