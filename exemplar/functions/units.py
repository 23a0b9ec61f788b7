"""Unit conversions as functions of the index: one for each ordered pair of units of a dimension."""

from __future__ import annotations

from decimal import Decimal, localcontext
from fractions import Fraction
from functools import lru_cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: What one unit is in the dimension's base, by definition or convention. Temperatures have an offset too.
UNITS: dict[str, dict[str, str]] = {
    "length": {"m": "1", "km": "1000", "cm": "0.01", "mm": "0.001", "um": "0.000001", "in": "0.0254", "ft": "0.3048", "yd": "0.9144", "mi": "1609.344", "nmi": "1852", "fathom": "1.8288", "rod": "5.0292", "chain": "20.1168", "furlong": "201.168"},
    "mass": {"kg": "1", "g": "0.001", "mg": "0.000001", "t": "1000", "lb": "0.45359237", "oz": "0.028349523125", "st": "6.35029318", "shortton": "907.18474", "longton": "1016.0469088", "gr": "0.00006479891", "ct": "0.0002", "troyoz": "0.0311034768"},
    "volume": {"l": "1", "ml": "0.001", "m3": "1000", "gal": "3.785411784", "qt": "0.946352946", "pt": "0.473176473", "cup": "0.2365882365", "floz": "0.0295735295625", "tbsp": "0.01478676478125", "tsp": "0.00492892159375", "impgal": "4.54609", "imppt": "0.56826125", "bbl": "158.987294928", "in3": "0.016387064", "ft3": "28.316846592"},
    "area": {"m2": "1", "km2": "1000000", "cm2": "0.0001", "ha": "10000", "acre": "4046.8564224", "ft2": "0.09290304", "in2": "0.00064516", "yd2": "0.83612736", "mi2": "2589988.110336"},
    "speed": {"m/s": "1", "km/h": "0.2777777777777777778", "mph": "0.44704", "kn": "0.5144444444444444444", "ft/s": "0.3048"},
    "time": {"s": "1", "min": "60", "h": "3600", "d": "86400", "wk": "604800", "ms": "0.001", "yr": "31557600"},
    "data": {"B": "1", "kB": "1000", "MB": "1000000", "GB": "1000000000", "KiB": "1024", "MiB": "1048576", "GiB": "1073741824", "bit": "0.125"},
    "angle": {"deg": "1", "rad": "57.29577951308232088", "turn": "360", "grad": "0.9", "arcmin": "0.0166666666666666667", "arcsec": "0.00027777777777777778"},
    "pressure": {"Pa": "1", "kPa": "1000", "bar": "100000", "atm": "101325", "psi": "6894.757293168", "mmHg": "133.322387415", "inHg": "3386.389"},
    "energy": {"J": "1", "kJ": "1000", "cal": "4.184", "kcal": "4184", "Wh": "3600", "kWh": "3600000", "BTU": "1055.05585262"},
    "power": {"W": "1", "kW": "1000", "hp": "745.6998715822702", "PS": "735.49875"},
}
#: A kelvin temperature is scale x (t + shift).
TEMPERATURES = {"C": ("1", "273.15"), "F": ("0.5555555555555555556", "459.67"), "K": ("1", "0"), "R": ("0.5555555555555555556", "0")}
#: Digits of slopes, offsets and results.
PLACES = 12


def _exact(text: str) -> Fraction:
    """Thirds and ninths are meant by their long decimals."""
    return Fraction(text).limit_denominator(10**9) if len(text.partition(".")[2]) > 15 else Fraction(text)


def _decimal(x: Fraction) -> Decimal:
    with localcontext() as c:
        c.prec = 60
        return (Decimal(x.numerator) / Decimal(x.denominator)).quantize(Decimal(1).scaleb(-PLACES))


@lru_cache(maxsize=1)
def conversions() -> dict[str, tuple[str, Decimal, Decimal]]:
    """``convert_<from>_<to>`` with its dimension, slope and offset."""
    out = {}
    for dimension, units in UNITS.items():
        for a, x in units.items():
            for b, y in units.items():
                if a != b:
                    out[f"convert_{a}_{b}"] = dimension, _decimal(_exact(x) / _exact(y)), Decimal(0)
    for a, (x, s) in TEMPERATURES.items():
        for b, (y, t) in TEMPERATURES.items():
            if a != b:
                slope = _exact(x) / _exact(y)
                out[f"convert_{a}_{b}"] = "temperature", _decimal(slope), _decimal(slope * Fraction(s) - Fraction(t))
    return out


def converted(value: Column, slope: Column, offset: Column) -> Column:
    """A plain decimal number in the other unit, to ``PLACES`` digits; null for anything else."""
    x = F.when(value.rlike("^-?[0-9]{1,12}(?:[.][0-9]{1,6})?$"), value.try_cast("decimal(18,6)"))
    # Slopes reach ten digits before the point; 18 + 22 digits would not fit, so the product is made in two parts.
    whole, part = F.floor(slope), slope - F.floor(slope)
    product = (x * whole.cast("decimal(14,0)")).cast(f"decimal(37,{PLACES})") + F.round(x * part.cast(f"decimal(13,{PLACES})"), PLACES).cast(f"decimal(32,{PLACES})")
    return (product + offset.cast(f"decimal(18,{PLACES})")).cast(f"decimal(37,{PLACES})").cast("string")


def conversion_column(name: str, value: Column) -> Column:
    _, slope, offset = conversions()[name]
    return converted(value, F.lit(slope), F.lit(offset))


def conversion_table(spark: SparkSession) -> DataFrame:
    """``(fn_id, dimension, slope, offset)``: as many rows as the fixed lists of units give, whatever the data."""
    rows = [(n, d, a, b) for n, (d, a, b) in conversions().items()]
    return spark.createDataFrame(rows, f"fn_id string, dimension string, slope decimal(28,{PLACES}), offset decimal(28,{PLACES})")
