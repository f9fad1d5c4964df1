"""The collector as a stream."""
