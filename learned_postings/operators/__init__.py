"""Statistics, partitioning, fitting, coding, and operators on compressed lists."""
