"""Errors raised before a job starts, when its predicted size is beyond a stated budget."""


class IntermediateExplosion(RuntimeError):
    """An intermediate relation would have more rows than allowed."""

    def __init__(self, what: str, rows: int, allowed: int):
        super().__init__(f"{what} would have {rows} rows; {allowed} are allowed")
        self.rows, self.allowed = rows, allowed


class MemoryBudgetExceeded(MemoryError):
    """A single-machine method would need more bytes than its budget."""

    def __init__(self, what: str, needed: int, budget: int):
        super().__init__(f"{what} needs {needed} bytes; the budget is {budget}")
        self.needed, self.budget = needed, budget


def guard_rows(what: str, rows: int, allowed: int) -> None:
    if rows > allowed:
        raise IntermediateExplosion(what, rows, allowed)
