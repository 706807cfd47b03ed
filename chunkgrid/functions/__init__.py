"""Part of the chunked-array engine."""
