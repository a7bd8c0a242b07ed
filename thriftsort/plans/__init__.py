"""Planning before a sort runs, and closed-form cost models."""
