"""Scalar functions used around the joins, by family; each is a list of (alias, expression in both dialects)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def url_host(url: Column) -> Column:
    return F.regexp_extract(url, "^[a-z]+://([^/?#]+)", 1)


def strings(c: Column) -> dict[str, Column]:
    return {
        "up": F.upper(c), "low": F.lower(c), "cut": F.substring(c, 1, 7), "size": F.length(c), "place": F.instr(c, "#"),
        "left_pad": F.lpad(c, 12, "*"), "swapped": F.translate(c, "#", "-"), "joined": F.concat_ws("/", c, F.lit("x")),
        "first_part": F.split(c, "#").getItem(0), "digits": F.regexp_extract(c, "([0-9]+)", 1), "masked": F.regexp_replace(c, "[0-9]", "9"), "trimmed": F.trim(F.concat(F.lit(" "), c)),
    }


def dates(c: Column) -> dict[str, Column]:
    return {
        "y": F.year(c), "m": F.month(c), "month_start": F.date_format(F.date_trunc("month", c), "yyyy-MM-dd"), "days": F.datediff(c, F.lit("1992-01-01").cast("date")),
        "next_week": F.date_format(F.date_add(c.cast("date"), 7), "yyyy-MM-dd"), "seconds": F.unix_timestamp(c), "day": F.date_format(c, "yyyy/MM/dd"),
    }


def maths(c: Column) -> dict[str, Column]:
    return {
        "up": F.ceil(c).cast("long"), "down": F.floor(c).cast("long"), "near": F.round(c, 1), "size": F.abs(-c), "root": F.round(F.sqrt(c), 6), "ln": F.round(F.log(c), 6),
        "square": F.round(F.pow(c, 2), 4), "most": F.greatest(c, F.lit(1000.0)), "least": F.least(c, F.lit(1000.0)), "rest": F.pmod(F.floor(c).cast("long"), F.lit(7)),
    }
