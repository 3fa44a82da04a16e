"""DataFrame operators over compiled plans: scans, engines, applications, measures."""
