"""Windows over event time, and streams of sequences and queries."""
