"""Steps while they arrive."""
