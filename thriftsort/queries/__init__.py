"""Registered queries; importing this package fills the catalog."""

from thriftsort.queries import measures, paper, relational, storage, streams  # noqa: F401
