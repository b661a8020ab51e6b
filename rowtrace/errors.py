"""What tracing refuses to do, by name."""


class LineageError(Exception):
    pass


class SearchBudgetExceeded(LineageError):
    """More items than the subset search may enumerate; the message names what to declare instead."""


class NotTraceable(LineageError):
    """The procedure would call a nondeterministic transformation again, or the trait is not there."""


class UnstableTransformation(LineageError):
    """Empty input gives output."""


class InverseNotUsable(LineageError):
    """An inverse traces aggregators only."""


class MissingIntermediate(LineageError):
    """A needed intermediate set was not saved."""


class NotInOutput(LineageError):
    """A traced row is no row of the output."""
