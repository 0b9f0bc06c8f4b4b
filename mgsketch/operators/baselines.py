"""The compared baselines in one place: heuristics, samples that repeats bias, and methods for graphs without repeats."""

from .degrees import domain_sample as degree_domain_sample
from .degrees import heavy_records, heavy_records_grid
from .degrees import record_sample as degree_record_sample
from .lossy import degrees as lossy_degrees
from .moments import domain_sample as moment_domain_sample
from .moments import record_sample as moment_record_sample
from .moments import records_tug_of_war, tug_of_war

__all__ = [
    "degree_domain_sample", "degree_record_sample", "heavy_records", "heavy_records_grid", "lossy_degrees",
    "moment_domain_sample", "moment_record_sample", "records_tug_of_war", "tug_of_war",
]
