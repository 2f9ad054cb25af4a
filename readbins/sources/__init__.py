"""Sources and sinks of reads, edges, labels and bins."""

from readbins.sources.readers import edge_list, reads_from_lines, read_records
from readbins.sources.sinks import write_bins, write_labels, write_report

__all__ = ["edge_list", "read_records", "reads_from_lines", "write_bins", "write_labels", "write_report"]
