"""Registry of the library's queries and of their SQL."""

from .workloads import experiments, methods, operators, streams

QUERIES: dict = {**methods.Q, **operators.Q, **streams.Q, **experiments.Q}
SQL: dict[str, str] = {**methods.S, **operators.S, **streams.S, **experiments.S}
