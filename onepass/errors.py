"""Errors of the engine."""


class SpecError(ValueError):
    """A design names a column that is missing or of a type that has no place in a matrix."""


class IncompatibleMoments(ValueError):
    """Two summaries of different designs cannot be added."""


class EmptyMoments(ValueError):
    """No rows were left to summarize."""


class PrecisionError(ValueError):
    """Exact sums would need more than 38 digits."""


class TooWide(ValueError):
    """The matrix does not fit a task; use strategy='tiled'."""


class SingularMoments(ValueError):
    """Some columns are combinations of earlier ones; `aliased` names them."""

    def __init__(self, aliased):
        self.aliased = list(aliased)
        super().__init__(f"singular: {', '.join(self.aliased)} depend on earlier columns")
