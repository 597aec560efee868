"""Plan-level pieces: materialisation and the schedule of block pairs."""
