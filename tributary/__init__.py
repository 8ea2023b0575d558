"""Connected components at very large scale, as DataFrame plans.

The package is split by role: ``sources`` (graphs, readers, generators, workload
builders), ``operators`` (the methods, their options, baselines, measures and
component analytics), ``functions`` (column expressions), ``plans`` (lineage
cuts, layouts, plan inspection) and ``streaming``.
"""

from tributary.operators.components import CCResult, connected_components
from tributary.sources.model import EdgeGraph

__all__ = ["CCResult", "EdgeGraph", "connected_components"]
