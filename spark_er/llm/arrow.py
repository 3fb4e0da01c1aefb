"""See spark_er.sources.arrow."""

from spark_er.sources.arrow import BATCH, slices, text_batches, values  # noqa: F401
