"""Sources and sinks: tables as files, directories of real files, signature lists, catalogue versions."""
