"""Flow of people through indoor places, computed from sparse reader sightings on Spark."""
