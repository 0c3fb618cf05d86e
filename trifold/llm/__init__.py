"""Operators of a training-data pipeline: text, pages and token streams.

Nothing outside this folder imports it; ``__spark_entry__.py`` adds its queries
only when it is there.  Conventions shared by all ten operators:

* inputs are DataFrames; columns an operator does not know are ignored and
  never clash, because every operator first projects what it reads;
* a null text is read as an empty one, whole texts are processed always;
* nothing sized by the data is collected to the driver or broadcast, lineage is
  cut through tables in the folder that ``spark.checkpoint.dir`` names.
"""
