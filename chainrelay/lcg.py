"""Pseudo-random integers by modular arithmetic that Spark and other engines do alike; all steps stay below 2^63."""

#: Fixed values of the generator.
P = 2147483647
A, B, C = 48271, 69621, 12345
A2, D = 16807, 127773


def partner_sql(i: str, j: str, n: str, div: str) -> str:
    """An expression in 0 .. n-1 of integers i and j; div is the engine's integer division, as a format of two operands."""
    h0 = f"(({A} * {i} + {B} * {j} + {C}) % {P})"
    h1 = f"(({A} * {h0}) % {P})"
    h2 = f"(({A2} * {h1} + {div.format(h1, D)}) % {P})"
    return f"({div.format(h2, 7)} % {n})"


SPARK_DIV, DUCK_DIV = "({0} div {1})", "({0} // {1})"
