"""Errors of the anonymisation methods."""


class InfeasibleAnonymity(ValueError):
    """The inputs cannot give every site its own K users."""
