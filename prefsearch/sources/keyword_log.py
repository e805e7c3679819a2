"""A data source `keyword_log`: text files of queries, one in a line, as (qid, keywords).

A line is `id<TAB>words`; a line without a tab gets its file's name and its number as id.
"""

from __future__ import annotations

import os
import re

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class KeywordLog(DataSource):
    @classmethod
    def name(cls) -> str:
        return "keyword_log"

    def schema(self) -> str:
        return "qid string, keywords array<string>"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        if os.path.isdir(self.path):
            return [InputPartition(os.path.join(self.path, f)) for f in sorted(os.listdir(self.path)) if not f.startswith((".", "_"))]
        return [InputPartition(self.path)]

    def read(self, partition):
        with open(partition.value, encoding="utf-8", errors="replace") as lines:
            for n, line in enumerate(lines):
                qid, tab, words = line.rstrip("\n").partition("\t")
                if not tab:
                    qid, words = f"{os.path.basename(partition.value)}:{n}", qid
                found = sorted(set(re.findall(r"[\w#]+", words.lower())))
                if found:
                    yield qid, found


def register(spark: SparkSession) -> None:
    spark.dataSource.register(KeywordLog)
