"""Drop what is already claimed before any costly work."""

from __future__ import annotations

from pyspark.sql import DataFrame


def precheck(foreign: DataFrame, ledger: DataFrame, enabled: bool = True) -> DataFrame:
    """Foreign events not in the ledger; all of them if the check is off.

    An anti join by id: exact, so no event is lost to a false positive.
    """
    return foreign.join(ledger.select("fid"), "fid", "left_anti") if enabled else foreign
