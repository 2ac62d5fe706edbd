"""nestagg: nested-aggregate programs (database, linear algebra, model training) on Spark.

Sub-packages: ``ir`` (the language), ``rewrite`` (the optimisation layers),
``plans`` (aggregate batches, join trees, views, layouts), ``exec``-style
lowering in ``operators``, ``ml`` (factorization machines, linear regression),
``la`` (linear algebra), ``sources``, ``functions``, ``streaming`` and
``frontend``.  ``llm`` holds the training-data operators; nothing else here
imports it.
"""

__version__ = "0.1.0"
