"""Training-data operators (quality, PII, WARC, dedup, decontamination, scoring, mixing).

Nothing outside this subpackage imports it; ``__spark_entry__.py`` adds its queries
through :mod:`setcontain.llm.registry` when the folder is present.
"""

import sys

from pyspark import cloudpickle

# Executors need no copy of this package: functions travel to them with their code.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
