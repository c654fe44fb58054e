"""Errors of the engine."""


class PathError(ValueError):
    """A path query or filter that cannot be used; says at which character."""

    def __init__(self, why: str, query: str = "", at: int | None = None):
        super().__init__(f"{why}: {query!r}" + ("" if at is None else f" at {at}"))


class StructureError(ValueError):
    """Brackets of a document that do not match."""

    def __init__(self, why: str, file: str = "", offset: int = -1):
        super().__init__(f"{why} in {file or 'document'} at byte {offset}")
        self.file, self.offset = file, offset


class SpeculationError(RuntimeError):
    """A guessed start of a range that is not where its predecessor ends."""

    def __init__(self, file: str, part: int, anchor: str, guessed: str, found: str):
        super().__init__(f"range {part} of {file}, started by {anchor!r}: guessed {guessed}, its predecessor ends at {found}")
        self.file, self.part, self.anchor = file, part, anchor
