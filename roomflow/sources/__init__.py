"""Inputs: floor plans, sightings drawn from given tables, a generator, storage."""
