"""Training-data operators: token counts, language, URLs, toxicity, decontamination, near copies, mixing, archives, neighbours, licences.

Nothing outside this subpackage imports it. Functions that run on executors are pickled by value, so executors need only
the public libraries they use, not this package on their path.
"""

import sys

from pyspark import cloudpickle

cloudpickle.register_pickle_by_value(sys.modules[__name__])
