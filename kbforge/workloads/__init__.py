"""The queries over the given tables, by part of the engine."""

from kbforge.registry import Registry

REGISTRY = Registry()

from kbforge.workloads import graph  # noqa: E402, F401
from kbforge.workloads import relational  # noqa: E402, F401
from kbforge.workloads import knowledge  # noqa: E402, F401
from kbforge.workloads import curation  # noqa: E402, F401
from kbforge.workloads import streams  # noqa: E402, F401
from kbforge.workloads import applications  # noqa: E402, F401
from kbforge.workloads import ablations  # noqa: E402, F401
from kbforge.workloads import formats  # noqa: E402, F401
