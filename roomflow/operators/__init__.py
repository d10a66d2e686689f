"""Relational operators on sightings, records, regions and bounds."""
