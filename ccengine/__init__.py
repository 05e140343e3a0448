"""Connected components of very large graphs on Spark: balanced distributed union-find and what surrounds it."""

from ccengine.operators.components import CCResult, connected_components
from ccengine.plans.conf import CCConf

__all__ = ["CCConf", "CCResult", "connected_components"]
