"""Typed failures of inputs and parameters."""


class PointError(ValueError):
    """The points break the schema: null or repeated ids, uneven lengths, non-finite coordinates."""


class ParameterError(ValueError):
    """k, z or eps lie outside what a method is defined for."""


def check_parameters(n: int, k: int, z: int = 0, eps: float = 1e-4) -> None:
    if n <= 0:
        raise PointError("there are no points")
    if not 0 < k <= n:
        raise ParameterError(f"k must lie between 1 and the number of points ({n}), not {k}")
    if not 0 <= z < n:
        raise ParameterError(f"z must lie between 0 and the number of points less one, not {z}")
    if not 0 < eps < 1 / 6:
        raise ParameterError(f"eps must lie between 0 and 1/6, not {eps}")
