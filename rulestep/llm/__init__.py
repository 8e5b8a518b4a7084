"""Operators for preparing training corpora (texts, URLs, tokens, audio).

Nothing else in the library imports this subpackage.  Its modules are pickled
by value, so executors need no copy of the repository on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
