"""User-defined forms. The built-in forms are the ones to use; these show that rules may call any code."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.udf import UserDefinedFunction


def page_owner() -> UserDefinedFunction:
    """Language segment of a URL's path, as an Arrow-batched function."""

    @F.pandas_udf("string")
    def of(urls: pd.Series) -> pd.Series:
        return urls.str.extract(r"^[a-z]+://[^/?#]+/([a-z]+)/", expand=False).fillna("")

    return of


def digest() -> UserDefinedFunction:
    """Order-independent digest of keys: their sum modulo 2**31 - 1."""

    @F.pandas_udf("long")
    def of(keys: pd.Series) -> int:
        return int(keys.sum() % (2**31 - 1))

    return of


def recipients_udtf():
    """(owner, recipients) to one row per recipient but the owner."""

    @F.udtf(returnType="recipient: string")
    class Recipients:
        def eval(self, owner: str, recipients: list) -> Iterator[tuple[str]]:
            for r in recipients:
                if r != owner:
                    yield (r,)

    return Recipients
