"""The sorters and each of their steps as relations."""
