"""How a page came to be: a stored file, a program at the server, or code embedded in the page."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MECHANISMS = ("stored file", "server program", "embedded server code", "embedded client code")


def mechanism_col(url: Column, html: Column) -> Column:
    return (
        F.when(url.rlike(r"(?i)\.(php|asp|jsp|shtml)([?#]|$)"), "embedded server code")
        .when(url.rlike(r"(?i)/cgi-bin/|\.cgi([?#]|$)|\?[^#]"), "server program")
        .when(html.rlike(r"(?i)<applet[ >]|<object[ >]|document\.write"), "embedded client code")
        .otherwise("stored file")
    )


def mechanism(pages: DataFrame) -> DataFrame:
    return pages.withColumn("mechanism", mechanism_col(F.col("url"), F.col("html")))
