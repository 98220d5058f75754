"""Index, searches, baselines, alignments and cost measures."""
