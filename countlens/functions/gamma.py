"""lgamma, digamma and trigamma of positive columns, as arithmetic that stays in generated code.

The argument is shifted by eight and the asymptotic series taken there; the shift is undone by the
logarithm of a product, or by a sum of reciprocals.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

SHIFT = 8


def lgamma(x: Column) -> Column:
    x = x.cast("double")
    z = x + SHIFT
    product = x
    for k in range(1, SHIFT):
        product = product * (x + k)
    w = 1.0 / (z * z)
    series = (1 / 12 - w * (1 / 360 - w * (1 / 1260 - w * (1 / 1680 - w * (1 / 1188))))) / z
    # Far out the product would pass the range of doubles, and the shift isn't needed.
    far = (x - 0.5) * F.log(x) - x + 0.5 * math.log(2 * math.pi) + 1.0 / (12.0 * x)
    return F.when(x > 1e15, far).otherwise((z - 0.5) * F.log(z) - z + 0.5 * math.log(2 * math.pi) + series - F.log(product))


def digamma(x: Column) -> Column:
    x = x.cast("double")
    z = x + SHIFT
    w = 1.0 / (z * z)
    out = F.log(z) - 0.5 / z - w * (1 / 12 - w * (1 / 120 - w * (1 / 252 - w * (1 / 240 - w * (1 / 132)))))
    for k in range(SHIFT):
        out = out - 1.0 / (x + k)
    return out


def trigamma(x: Column) -> Column:
    x = x.cast("double")
    z = x + SHIFT
    w = 1.0 / (z * z)
    out = 1.0 / z + w / 2 + w / z * (1 / 6 - w * (1 / 30 - w * (1 / 42 - w * (1 / 30))))
    for k in range(SHIFT):
        out = out + 1.0 / ((x + k) * (x + k))
    return out
