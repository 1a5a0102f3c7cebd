"""Decisions taken before Catalyst sees a plan: needed sides, placement, routing, shipping, scans."""
