"""From queries to the blocks they need: filter extraction, skip decisions, scans."""
